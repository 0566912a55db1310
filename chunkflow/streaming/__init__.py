"""Continuing streams: chunking with state, deduplication under a watermark, ingestion into a store, event-time windows."""
