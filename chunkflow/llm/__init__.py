"""Corpus preparation operators (ten of them) on Spark; nothing else in the library imports this subpackage."""
