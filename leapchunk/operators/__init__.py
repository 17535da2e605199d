"""Chunkers, deduplication, locality, and measures as functions over DataFrames."""
