"""Bytes and digests of chunks, taken where the stream's bytes are: no payload crosses a shuffle.

Streams in rows are chunked and sliced in one narrow pass. Files are read again by ranges: chunk lists meet by (file, range), and the task of a range reads its chunks one
after the other; only (stream, start, end) rows are shuffled.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..rollhash.kernels import match_ends
from ..schemas import CHUNK_FIELDS, keys_of, with_keys
from ..spec import ChunkSpec
from .select import chunk_table, cuts_sparse

ALGORITHMS = ("sha1", "sha256")


def with_bytes(streams: DataFrame, spec: ChunkSpec, kernel: str = "auto") -> DataFrame:
    """Content-defined chunks of streams that fit a task, with their bytes (column ``data``). Null payloads count as empty; rows of one id are chunked apart."""
    keys = keys_of(streams)

    def mapper(batches):
        for batch in batches:
            body = batch.column("payload")
            for i in range(batch.num_rows):
                buf = (body[i].as_buffer() or pa.py_buffer(b"")).to_pybytes()
                if not buf:
                    continue
                at = match_ends(buf, spec, kernel)
                cuts = cuts_sparse(at, len(buf), spec)
                t = chunk_table([batch.column(k)[i].as_py() for k in keys], [batch.schema.field(k) for k in keys], cuts, at, len(buf), spec)
                offsets = pa.py_buffer(np.array([0, *cuts], np.int64))
                data = pa.LargeBinaryArray.from_buffers(pa.large_binary(), len(cuts), [None, offsets, pa.py_buffer(buf)])
                yield from t.append_column("data", data.cast(pa.binary())).to_batches()

    return streams.select(*keys, "payload").mapInArrow(mapper, with_keys(streams, [*CHUNK_FIELDS, T.StructField("data", T.BinaryType())]))


def fixed_with_bytes(streams: DataFrame, size: int) -> DataFrame:
    """Chunks of equal size with their bytes, in SQL functions alone."""
    keys = keys_of(streams)
    at = streams.where("n_bytes > 0").select(*keys, "n_bytes", "payload", F.posexplode(F.sequence(F.lit(0).cast("long"), F.col("n_bytes") - 1, F.lit(size).cast("long"))).alias("chunk_no", "start"))
    end = F.least(F.col("start") + size, F.col("n_bytes"))
    return at.select(*keys, F.col("chunk_no").cast("int").alias("chunk_no"), "start", end.alias("end"), (end - F.col("start")).alias("len"), F.substring("payload", (F.col("start") + 1).cast("int"), F.lit(size)).alias("data"))


def _by_ranges(chunks: DataFrame, read_bytes: int, take, field: T.StructField) -> DataFrame:
    shape = T.StructType([*chunks.schema.fields, field])
    names = chunks.columns

    def read(group: pa.Table) -> pa.Table:
        from ..sources.byte_ranges import open_path

        group = group.select(names).sort_by("start")
        system, root = open_path(group.column("stream_id")[0].as_py())
        out = []
        with system.open_input_file(root) as f:
            for a, b in zip(group.column("start").to_pylist(), group.column("end").to_pylist()):
                f.seek(a)
                out.append(take(f.read(b - a)))
        return group.append_column(field.name, pa.array(out, pa.string() if field.dataType == T.StringType() else pa.binary()))

    return chunks.groupBy("stream_id", F.expr(f"start div {int(read_bytes)}L").alias("range_")).applyInArrow(read, shape)


def digests_of_files(chunks: DataFrame, algo: str = "sha1", read_bytes: int = 256 << 20) -> DataFrame:
    """chunks of files (``stream_id`` is the path) with ``fp``. A task holds one chunk's bytes at a time."""
    if algo not in ALGORITHMS:
        raise ValueError(f"unknown digest {algo}")
    return _by_ranges(chunks, read_bytes, lambda data: hashlib.new(algo, data).hexdigest(), T.StructField("fp", T.StringType()))


def bytes_of_files(chunks: DataFrame, read_bytes: int = 16 << 20) -> DataFrame:
    """chunks of files with their bytes; a task holds the chunks that start in one range."""
    return _by_ranges(chunks, read_bytes, lambda data: data, T.StructField("data", T.BinaryType()))
