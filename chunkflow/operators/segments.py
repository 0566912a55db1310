"""Segmentation of streams. A row is a batch of adjacent segments that shares one halo of window - 1 bytes."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..schemas import keys_of
from ..spec import ChunkSpec, SegmentSpec


def segmentize(streams: DataFrame, seg: SegmentSpec, spec: ChunkSpec, halo: bool = True) -> DataFrame:
    """keys, seg_no (first of the batch), seg_start, seg_len, base (stream offset of the body's first byte), n_bytes (of the stream), body.

    Right halo: the row owns the windows that start in it; left halo: those that end in it. Without halo, windows over an edge belong to no row."""
    keys = keys_of(streams)
    size = F.lit(seg.bytes) if seg.count is None else F.greatest(F.lit(1), F.ceil(F.col("n_bytes") / seg.count))
    step = (size * seg.batch).cast("long")
    at = streams.where("n_bytes > 0").withColumn("step_", step).withColumn("seg_start", F.explode(F.sequence(F.lit(0).cast("long"), F.col("n_bytes") - 1, F.col("step_"))))
    at = at.withColumn("seg_len", F.least(F.col("step_"), F.col("n_bytes") - F.col("seg_start"))).withColumn("seg_no", (F.col("seg_start") / size).cast("int"))
    extra = spec.window - 1 if halo else 0
    if seg.halo == "right":
        base, length = F.col("seg_start"), F.col("seg_len") + extra
    else:
        base = F.greatest(F.lit(0).cast("long"), F.col("seg_start") - extra)
        length = F.col("seg_start") + F.col("seg_len") - base
    return at.select(*keys, "seg_no", "seg_start", "seg_len", base.alias("base"), "n_bytes", F.substring("payload", (base + 1).cast("int"), length.cast("int")).alias("body"))


def segment_plan(streams: DataFrame, seg: SegmentSpec, spec: ChunkSpec) -> DataFrame:
    """Per stream: segments, batches and halo bytes read twice."""
    size = F.lit(seg.bytes) if seg.count is None else F.greatest(F.lit(1), F.ceil(F.col("n_bytes") / seg.count))
    segments = F.ceil(F.col("n_bytes") / size).cast("long")
    batches = F.ceil(F.col("n_bytes") / (size * seg.batch)).cast("long")
    return streams.select(*keys_of(streams), "n_bytes", segments.alias("segments"), batches.alias("batches"), (F.greatest(batches - 1, F.lit(0)) * (spec.window - 1)).cast("long").alias("halo_bytes"))
