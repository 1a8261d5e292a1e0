"""Operators for training-data pipelines: scans, quality, deduplication, decontamination, mixing."""
