"""Measures, masks and user-defined functions."""
