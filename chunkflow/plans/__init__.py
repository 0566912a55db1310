"""Compositions of operators: the experiments, and the registry of queries with their SQL oracles."""
