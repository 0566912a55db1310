"""Stage 1: every window of every segment is hashed and tested; matches are (stream, position). Narrow: no shuffle."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.expressions import cdc_hash
from ..rollhash.kernels import LANES, match_ends
from ..arrow import byte_buffer, row_blocks
from ..schemas import keys_of, with_keys
from ..spec import ChunkSpec

#: Bytes of short bodies that are hashed together.
BLOCK_BYTES = 1 << 20


def candidates(segments: DataFrame, spec: ChunkSpec, kernel: str = "auto", lanes: int = LANES) -> DataFrame:
    """keys, pos: exclusive ends of all matching windows, in stream bytes. Payloads end here."""
    keys = keys_of(segments)

    def mapper(batches):
        for batch in batches:
            raw, offsets = byte_buffer(batch.column("body"))
            base = batch.column("base").to_numpy(zero_copy_only=False)
            rows, ends = [], []
            for a, b in row_blocks(offsets, BLOCK_BYTES):
                # short bodies are hashed together; a window that touches two rows is no window
                found = match_ends(raw[offsets[a] : offsets[b]].tobytes(), spec, kernel, lanes) + offsets[a]
                row = np.searchsorted(offsets, found, "left") - 1
                inside = found - spec.window >= offsets[row]
                rows.append(row[inside])
                ends.append(found[inside] - offsets[row[inside]] + base[row[inside]])
            if rows:
                take = pa.array(np.concatenate(rows))
                yield pa.RecordBatch.from_arrays([*(batch.column(k).take(take) for k in keys), pa.array(np.concatenate(ends).astype(np.int64))], [*keys, "pos"])

    return segments.select(*keys, "base", "body").mapInArrow(mapper, with_keys(segments, [T.StructField("pos", T.LongType())]))


def candidates_catalyst(streams: DataFrame, spec: ChunkSpec) -> DataFrame:
    """Stage 1 in SQL functions alone (crc32 family): an independent check of the kernels; window bytes are hashed from scratch at each position."""
    keys = keys_of(streams)
    ends = streams.where(F.col("n_bytes") >= spec.window).withColumn("pos", F.explode(F.sequence(F.lit(spec.window).cast("long"), F.col("n_bytes"))))
    return ends.where(spec.matches_column(cdc_hash(F.col("payload"), F.col("pos"), spec.window))).select(*keys, "pos")


def candidate_density(cands: DataFrame, streams: DataFrame, spec: ChunkSpec) -> DataFrame:
    """Matches over bytes, beside the expected 1 / avg."""
    c = cands.agg(F.count("*").alias("candidates"))
    n = streams.agg(F.sum("n_bytes").alias("n_bytes"))
    return c.join(F.broadcast(n)).select("candidates", "n_bytes", F.round(F.col("candidates") / F.col("n_bytes"), 9).alias("density"), F.lit(round(1 / spec.avg, 9)).alias("expected"))
