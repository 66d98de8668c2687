"""Corpus operators for training data: scans, mixing, search, dedup, extraction, scoring, packing."""
