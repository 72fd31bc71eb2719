"""Operators of a training-data pipeline: deduplication, search, tokenising, scanning, scoring and packing."""
