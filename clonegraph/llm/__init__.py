"""Operators for training-data corpora: dedup, scans, mixing, encoding, search.

Self-contained: nothing else in the library imports this subpackage.
"""
