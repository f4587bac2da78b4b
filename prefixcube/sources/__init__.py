"""Scans, sinks and the scratch files of external runs."""
