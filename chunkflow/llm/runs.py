"""Packed runs of (hash, document, place) that meet by hash range.

A block's hashes are collapsed before they are sent: places known to repeat inside the block pass through, of each hash the first place stands for the block. So a
hash held by any number of rows is sent once per block. Where runs of a range meet, hashes that several blocks hold show.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import mix64
from .wordhash import bucket_of, pack, unpack

NO_ID = np.iinfo(np.int64).max
#: A run: kind 0 holds hashes with their places, in a range of hashes; kind 1 holds places that are known to repeat, in any range.
RUN = "bucket int, kind int, run binary"
_RUN_SCHEMA = pa.schema([("bucket", pa.int32()), ("kind", pa.int32()), ("run", pa.binary())])
#: Places in a range of documents.
FOUND = "bucket int, run binary"


def id_lists(ids: np.ndarray, places: np.ndarray) -> tuple[pa.Array, pa.Array]:
    """(id, list of places), one row per id."""
    order = np.lexsort((places, ids))
    ids, places = ids[order], places[order]
    at = np.flatnonzero(np.r_[True, ids[1:] != ids[:-1]]) if len(ids) else np.zeros(0, np.int64)
    return pa.array(ids[at], pa.int64()), pa.ListArray.from_arrays(pa.array(np.r_[at, len(ids)].astype(np.int32)), pa.array(places.astype(np.int32)))


def repeated(*keys: np.ndarray) -> np.ndarray:
    """For sorted keys: whether a row equals the one before it."""
    same = np.ones(max(len(keys[0]) - 1, 0), bool)
    for k in keys:
        same &= k[1:] == k[:-1]
    return np.r_[False, same] if len(keys[0]) else np.zeros(0, bool)


def later_places(again: np.ndarray, ids: np.ndarray, places: np.ndarray) -> np.ndarray:
    """Rows whose group starts at another (id, place); identical rows hold one place and do not repeat each other."""
    first = np.flatnonzero(~again)
    lead = np.repeat(first, np.diff(np.r_[first, len(again)]))
    return again & ((ids != ids[lead]) | (places != places[lead]))


def _cut(which: np.ndarray, buckets: int):
    """(bucket, rows) of the buckets that have rows."""
    order = np.argsort(which, kind="stable")
    edges = np.searchsorted(which[order], np.arange(buckets + 1))
    return [(int(b), order[edges[b] : edges[b + 1]]) for b in np.flatnonzero(np.diff(edges))]


def emit_runs(h: np.ndarray, columns: list[np.ndarray], ids: np.ndarray, places: np.ndarray, buckets: int, known: np.ndarray):
    """Packed runs by hash range, and one of the places that are known to repeat."""
    parts = _cut(bucket_of(h, buckets), buckets)
    rows = [(b, 0, pack([c[o] for c in columns], ids[o], places[o])) for b, o in parts]
    if len(known):
        rows.append((int(known[0].sum() % buckets), 1, pack([], known[:, 0], known[:, 1])))
    if rows:
        yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows), _RUN_SCHEMA)], schema=_RUN_SCHEMA)


def meet_runs(kinds: list[str], all_of_group: bool, buckets: int):
    """Grouped mapper over one hash range: places of hashes met more than once (all of them, or all but the first), packed by document range."""

    def merge(group: pa.Table) -> pa.Table:
        kind, blobs = group.column("kind").to_pylist(), group.column("run").to_pylist()
        ids, places = [np.zeros(0, np.int64)], [np.zeros(0, np.int32)]
        if passed := [x for x, k in zip(blobs, kind) if k]:
            _, i, p = unpack(passed, [])
            ids.append(i)
            places.append(p)
        if met := [x for x, k in zip(blobs, kind) if not k]:
            cols, i, p = unpack(met, kinds)
            order = np.lexsort((p, i, *cols[::-1]))
            cols, i, p = [c[order] for c in cols], i[order], p[order]
            again = repeated(*cols)
            hit = again | np.r_[again[1:], False] if all_of_group else later_places(again, i, p)
            ids.append(i[hit])
            places.append(p[hit])
        ids, places = np.concatenate(ids), np.concatenate(places)
        parts = _cut(bucket_of(mix64(ids.astype(np.uint64)), buckets), buckets)
        return pa.table({"bucket": pa.array([b for b, _ in parts], pa.int32()), "run": pa.array([pack([], ids[o], places[o]) for _, o in parts], pa.binary())})

    return merge


def _gather(group: pa.Table) -> pa.Table:
    _, ids, places = unpack(group.column("run").to_pylist(), [])
    both = np.unique(np.column_stack([ids, places.astype(np.int64)]), axis=0)
    return pa.Table.from_arrays(list(id_lists(both[:, 0], both[:, 1])), ["id", "places"])


def place_lists(runs: DataFrame, kinds: list[str], all_of_group: bool, buckets: int) -> DataFrame:
    """id, places (distinct, ascending) of what runs have more than once; one row per document that has any."""
    found = runs.groupBy("bucket").applyInArrow(meet_runs(kinds, all_of_group, buckets), FOUND)
    return found.groupBy("bucket").applyInArrow(_gather, "id long, places array<int>")
