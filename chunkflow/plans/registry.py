"""All queries of the engine, and the SQL oracles of those that SQL expresses."""

from __future__ import annotations

from . import queries_chunks, queries_dedup, queries_sets

QUERIES: dict = {**queries_chunks.QUERIES, **queries_dedup.QUERIES, **queries_sets.QUERIES}
ORACLES: dict = {**queries_chunks.ORACLES, **queries_dedup.ORACLES, **queries_sets.ORACLES}
