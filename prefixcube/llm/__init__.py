"""Training-data operators: tokens, private data, chat, near copies, language, models, quality.

Nothing else in the library imports this subpackage.
"""
