"""Shared plumbing of the corpus operators: table reading, scratch tables, Arrow text buffers.

Scratch tables replace checkpoints: each is one Parquet folder below ``spark.checkpoint.dir``, the
folder that a cluster shares between driver and executors, so a lost executor never loses one.
"""

from __future__ import annotations

import ctypes

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..scratch import Scratch, scratch_dir, scratch_scope  # noqa: F401

#: Bytes that meet in one hash range, about.
RANGE_BYTES = 64 << 20

#: The white space of the word rule ``[^\x20\x09-\x0D]+``, as a Java and Python character class body.
SPACE = r"\x20\x09-\x0D"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given Parquet tables; only Spark touches the path."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


#: What a Python worker holds beyond a task, by operator: functions that let go of it.
_held: dict[str, object] = {}


def hold(owner: str, let_go) -> None:
    _held[owner] = let_go


def frugal(mapper, owner: str = ""):
    """The mapper, which first makes the worker let go of what other operators hold, and at its end hands freed memory back to the system.

    Workers outlive their tasks, so without this their peaks add up over the stages of a job."""

    def run(batches):
        for name in [n for n in _held if n != owner]:
            _held.pop(name)()
        try:
            yield from mapper(batches)
        finally:
            hand_back()

    return run


def hand_back() -> None:
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):  # another C library
        pass


def free_name(name: str, columns: list[str]) -> str:
    """The name, lengthened until no column has it (in any case)."""
    taken = {c.lower() for c in columns}
    while name.lower() in taken:
        name += "_"
    return name


def shuffle_width(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions", "200"))


def hash_ranges(spark: SparkSession, n_bytes: int | None) -> int:
    """Hash ranges for so many bytes: one per ``RANGE_BYTES``, and no fewer than a shuffle has partitions. A group's memory is bounded by this, whatever that setting;
    the groups of one partition are worked on one after the other."""
    return max(shuffle_width(spark), -(-int(n_bytes or 0) // RANGE_BYTES))


def words_expr(text: str) -> str:
    """SQL for the array of words of a string column (null or blank: an empty array)."""
    in_sql = SPACE.replace("\\", "\\\\")
    return f"filter(split(coalesce({text}, ''), '[{in_sql}]+'), w -> w <> '')"


def fold_spaces(text: Column) -> Column:
    """Each run of white space becomes one space; null counts as empty."""
    return F.regexp_replace(F.coalesce(text, F.lit("")), f"[{SPACE}]+", " ")


def crc_bucket(doc_id: Column, n: int) -> Column:
    return F.crc32(doc_id.cast("string").cast("binary")) % n


def text_buffer(col: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """UTF-8 bytes and row offsets of a string or binary column; nulls count as empty. No copy if none is null."""
    if isinstance(col, pa.ChunkedArray):
        col = col.combine_chunks()
    if col.null_count:
        col = col.fill_null("" if pa.types.is_string(col.type) or pa.types.is_large_string(col.type) else b"")
    if pa.types.is_string(col.type) or pa.types.is_binary(col.type):
        kind, width = np.int32, 4
    else:
        kind, width = np.int64, 8
    _, offs, data = col.buffers()
    offsets = np.frombuffer(offs, kind, len(col) + 1, col.offset * width).astype(np.int64) if len(col) else np.zeros(1, np.int64)
    raw = np.frombuffer(data, np.uint8)[offsets[0] : offsets[-1]] if data is not None and len(col) else np.zeros(0, np.uint8)
    return raw, offsets - offsets[0]


def mix64(x: np.ndarray) -> np.ndarray:
    """A published 64-bit finaliser (shift-multiply avalanche); constants are fixed values."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x
