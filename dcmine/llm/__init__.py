"""Operators of a training-data pipeline: dedup, scans, classifiers, search and encoding."""
