"""chunkflow: content-defined chunking and deduplication on Spark."""
