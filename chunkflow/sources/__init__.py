"""Streams from tables, files and byte ranges; sinks for stores and recipes."""
