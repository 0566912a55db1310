"""Chunking, baselines, deduplication and measures as functions from DataFrames to DataFrames."""
