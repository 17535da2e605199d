"""Hint-guided content-defined chunking and deduplication on Spark."""
