"""Exact deduplication by a tree merge of sorted digest runs.

Every input task turns its rows into one run: digests sorted, equal ones collapsed to (smallest id, count).
A run is cut by digest range into buckets, so no later task holds more than one range. In each
round the runs of a bucket meet in groups of ``fan`` (binomial tree, ``fan`` = 2^k exchanges k binomial levels at once),
are merged and collapsed again. A key is the SHA-256 digest with the length and a second,
independent 64-bit hash of the text: equality of digests alone is verified against both at every level.
A group of copies therefore crosses the network once per run and not once per row, however large it is.

Nulls: a null text counts as empty. A null id never wins over another one; if all ids of a group are null the
kept id is null. Rows that repeat with the same id are all kept if their id is the smallest. An empty table gives no rows.
Extra columns are ignored. No text is cut.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Scratch, fold_spaces, frugal, hash_ranges, table

KEY_WORDS = 6  # four words of SHA-256, then length and second hash
NO_ID = np.iinfo(np.int64).max  # stands for a null id inside runs
#: Runs that meet in a node of the tree: 4 exchange two binomial levels at once.
FAN = 16


def digests(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", row_col: str | None = None) -> DataFrame:
    """id, row, hex digest and the packed 48-byte key of each row's normalised text."""
    row = F.lit(0) if row_col is None else F.col(row_col)
    norm = docs.select(F.col(id_col).cast("long").alias("id"), row.cast("long").alias("row"), fold_spaces(F.col(text_col)).alias("norm"))
    hexed = norm.select("id", "row", F.sha2(F.col("norm").cast("binary"), 256).alias("sha"), F.octet_length("norm").cast("long").alias("n_bytes"), F.xxhash64("norm").alias("second"))
    key = F.unhex(F.concat("sha", F.lpad(F.hex("n_bytes"), 16, "0"), F.lpad(F.hex("second"), 16, "0")))
    return hexed.select("id", "row", "sha", key.alias("key"))


def _collapse(keys: np.ndarray, ids: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Sort by key, then one row per key with the smallest (id, row) and the summed count."""
    order = np.lexsort((*ids.T[::-1], *keys.T[::-1]))
    keys, ids, counts = keys[order], ids[order], counts[order]
    first = np.r_[True, (keys[1:] != keys[:-1]).any(axis=1)] if len(keys) else np.zeros(0, bool)
    at = np.flatnonzero(first)
    return keys[at], ids[at], np.add.reduceat(counts, at) if len(at) else counts


def _pack(keys: np.ndarray, ids: np.ndarray, counts: np.ndarray) -> bytes:
    return np.column_stack([keys, ids.view(np.uint64), counts.view(np.uint64)]).tobytes()


def _unpack(blobs: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    both = np.concatenate([np.frombuffer(b, np.uint64).reshape(-1, KEY_WORDS + 3) for b in blobs])
    return both[:, :KEY_WORDS], both[:, KEY_WORDS : KEY_WORDS + 2].view(np.int64), both[:, KEY_WORDS + 2].view(np.int64)


def _runs(buckets: int, run_rows: int):
    """Arrow mapper: rows of one task -> sorted, collapsed runs, one blob per (run, bucket)."""

    def flush(held):
        keys = np.concatenate([k for k, _ in held])
        ids = np.concatenate([i for _, i in held])
        keys, ids, counts = _collapse(keys, ids, np.ones(len(ids), np.int64))
        which = ((keys[:, 0] >> np.uint64(32)) * np.uint64(buckets)) >> np.uint64(32)  # ranges of the leading digest word
        edges = np.searchsorted(which, np.arange(buckets + 1, dtype=np.uint64))
        full = np.flatnonzero(np.diff(edges)).tolist()
        blobs = [_pack(keys[edges[b] : edges[b + 1]], ids[edges[b] : edges[b + 1]], counts[edges[b] : edges[b + 1]]) for b in full]
        run = TaskContext.get().partitionId()
        return pa.RecordBatch.from_arrays([pa.array([run] * len(full), pa.int64()), pa.array(full, pa.int32()), pa.array(blobs, pa.binary())], ["run", "bucket", "blob"])

    def mapper(batches):
        held, n = [], 0
        for batch in batches:
            if not batch.num_rows:
                continue
            raw = b"".join(batch.column("key").to_pylist())
            keys = np.frombuffer(raw, ">u8").reshape(-1, KEY_WORDS).astype(np.uint64)
            held.append((keys, np.column_stack([batch.column(c).fill_null(NO_ID).to_numpy(zero_copy_only=False).astype(np.int64) for c in ("id", "row")])))
            n += len(keys)
            if n >= run_rows:
                yield flush(held)
                held, n = [], 0
        if held:
            yield flush(held)

    return mapper


def _merge(group: pa.Table) -> pa.Table:
    """One node of the tree: the runs of a bucket below one parent become one run."""
    merged = _pack(*_collapse(*_unpack(group.column("blob").to_pylist())))
    return pa.table({"run": group.column("run").slice(0, 1), "bucket": group.column("bucket").slice(0, 1), "blob": pa.array([merged], pa.binary())})


def _rows(group: pa.Table) -> pa.Table:
    """The root of a tree: its runs are merged, and groups of two or more members become rows."""
    keys, ids, counts = _collapse(*_unpack(group.column("blob").to_pylist()))
    at = np.flatnonzero(counts > 1)
    packed = keys[at].astype(">u8")
    return pa.Table.from_arrays([pa.array([x.tobytes() for x in packed], pa.binary()), pa.array(ids[at, 0], mask=ids[at, 0] == NO_ID), pa.array(ids[at, 1]), pa.array(counts[at])], ["key", "keep_id", "keep_row", "group_size"])


def merged_runs(keyed: DataFrame, fan: int = FAN, run_rows: int = 500_000) -> DataFrame:
    """key, keep_id, keep_row and group_size of every key held by two rows or more. ``keyed`` is a table, so its tasks are known without a job.

    No stage runs two Python functions: a task has one worker beside it, not two."""
    buckets = hash_ranges(keyed.sparkSession, 8 * (KEY_WORDS + 3) * keyed.count())
    shape = "run long, bucket int, blob binary"
    keyed = keyed.select("id", "row", "key")
    runs, last = keyed.mapInArrow(frugal(_runs(buckets, run_rows)), shape), keyed.rdd.getNumPartitions() - 1
    while True:
        last //= fan
        if last <= 0:
            return runs.groupBy("bucket").applyInArrow(_rows, "key binary, keep_id long, keep_row long, group_size long")
        runs = runs.withColumn("run", F.floor(F.col("run") / fan).cast("long")).groupBy("bucket", "run").applyInArrow(_merge, shape)


def exact_dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", fan: int = FAN, row_col: str | None = None) -> DataFrame:
    """One row per input row: id, (row,) keep_id, group_size, kept, text_sha256.

    ``row_col`` names a column with a number of each row: it breaks ties of the id, is returned, and exactly one row of a group is kept."""
    scratch = Scratch(docs.sparkSession, "exact")
    keyed = scratch.keep(digests(docs, id_col, text_col, row_col), "digests")
    groups = scratch.keep(merged_runs(keyed, fan), "groups")
    joined = keyed.join(groups, "key", "left")  # both sides come from tables, so AQE may split a hot key
    keep = F.when(F.col("group_size").isNull(), F.col("id")).otherwise(F.col("keep_id"))
    own = [F.col("row").alias(row_col)] if row_col else []
    return joined.select(
        F.col("id").alias(id_col), *own, keep.alias("keep_id"), F.coalesce("group_size", F.lit(1)).cast("long").alias("group_size"),
        (F.col("group_size").isNull() | (F.col("id").eqNullSafe(keep) & (F.col("row") == F.col("keep_row")))).alias("kept"), F.col("sha").alias("text_sha256"),
    )


def op7_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup(table(spark, sf_dir, "documents"))


OP7_SQL = r"""
WITH n AS (SELECT doc_id, regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', ' ', 'g') AS t FROM documents)
SELECT doc_id, min(doc_id) OVER (PARTITION BY t) AS keep_id, count(*) OVER (PARTITION BY t) AS group_size,
       doc_id = min(doc_id) OVER (PARTITION BY t) AS kept, sha256(t) AS text_sha256
FROM n
"""
