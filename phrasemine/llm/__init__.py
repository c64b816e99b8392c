"""Operators for preparing training text: scans, duplicates, scores, search and tokens.

Nothing outside this subpackage and ``corpus_pipeline.py`` imports it.
"""
