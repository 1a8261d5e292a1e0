"""Compressed string dictionaries on Spark."""

__version__ = "0.1.0"
