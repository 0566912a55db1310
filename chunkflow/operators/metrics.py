"""Measures: ratio loss, invariability, hashing cost, scan cost, chunk statistics, speedups."""

from __future__ import annotations

import math
import time

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..schemas import keys_of
from ..spec import ChunkSpec, SegmentSpec


def ratio_reduction(method: DataFrame, base: DataFrame, by: list[str]) -> DataFrame:
    """100 * (1 - ratio of the method / ratio of the base), per group; both from ``dedup_ratio``."""
    b = base.select(*by, F.col("ratio").alias("base_ratio"))
    return method.join(b, by).select(*by, "ratio", "base_ratio", F.round(100 * (1 - F.col("ratio") / F.col("base_ratio")), 4).alias("reduction_pct"))


def cut_diff(a: DataFrame, b: DataFrame) -> DataFrame:
    """Cuts of two methods: common, only in the first, only in the second."""
    keys = [*keys_of(a), "end"]
    x, y = a.select(*keys).withColumn("in_a", F.lit(1)), b.select(*keys).withColumn("in_b", F.lit(1))
    m = x.join(y, keys, "full_outer")
    one = lambda c: F.coalesce(F.sum(F.when(c, 1).otherwise(0)), F.lit(0)).cast("long")
    return m.agg(one(F.col("in_a").isNotNull() & F.col("in_b").isNotNull()).alias("common"), one(F.col("in_b").isNull()).alias("only_a"), one(F.col("in_a").isNull()).alias("only_b"))


def checksum(chunks: DataFrame) -> DataFrame:
    """Order-free mark of a cut set, for comparisons at scale: XOR and sum of hashes (a cut listed twice cancels in the first only), and the count."""
    h = F.xxhash64(*keys_of(chunks), "end")
    return chunks.agg(F.bit_xor(h).alias("mark"), F.sum(h.cast("decimal(38,0)")).alias("total"), F.count("*").alias("chunks"))


def hash_cost(chunks: DataFrame, streams: DataFrame, spec: ChunkSpec, seg: SegmentSpec) -> DataFrame:
    """Bytes hashed by the sequential chunker on these chunks, by the two-stage chunker, and in halos."""
    w = spec.window
    first = F.greatest(F.col("start") + spec.min, F.lit(w))
    seq = chunks.agg(F.sum(F.when(F.col("end") >= first, F.col("end") - first + w).otherwise(0)).alias("sequential_bytes"))
    rows = F.ceil(F.col("n_bytes") / (seg.bytes * seg.batch))
    two = streams.agg(F.sum(F.greatest(F.col("n_bytes") - w + 1, F.lit(0))).alias("two_stage_windows"), F.sum(F.greatest(rows - 1, F.lit(0)) * (w - 1)).cast("long").alias("halo_bytes"), F.sum("n_bytes").alias("n_bytes"))
    return two.join(F.broadcast(seq)).select("n_bytes", "sequential_bytes", "two_stage_windows", "halo_bytes")


def model_share(spec: ChunkSpec) -> float:
    """Expected share of bytes that the sequential chunker hashes."""
    m = spec.min + spec.avg * (1 - math.exp(-(spec.max - spec.min) / spec.avg))
    return (m - spec.min + spec.window) / m


def chunk_stats(chunks: DataFrame, by: list[str] | None = None) -> DataFrame:
    return chunks.groupBy(*(by or [])).agg(
        F.count("*").alias("chunks"), F.sum("len").alias("bytes"), F.min("len").alias("min_len"), F.max("len").alias("max_len"), F.round(F.avg("len"), 4).alias("avg_len")
    )


def resync_distance(alone: DataFrame, exact: DataFrame, segment_bytes: int) -> DataFrame:
    """After each segment edge, bytes until the segment-parallel cuts meet the exact ones again (null: not before the stream's end)."""
    keys = keys_of(alone)
    both = alone.select(*keys, "end").join(exact.select(*keys, "end"), [*keys, "end"])
    edges = alone.where("cut_kind = 'segment'").select(*keys, F.col("end").alias("edge"))
    # the first common cut after the edge: one as-of pass instead of a range join
    marks = edges.select(*keys, F.col("edge").alias("at"), F.lit(True).alias("is_edge")).unionByName(both.select(*keys, F.col("end").alias("at"), F.lit(False).alias("is_edge")))
    w = Window.partitionBy(*keys).orderBy("at", F.col("is_edge").cast("int")).rowsBetween(1, Window.unboundedFollowing)
    nxt = F.first(F.when(~F.col("is_edge"), F.col("at")), ignorenulls=True).over(w)
    return marks.withColumn("next_", nxt).where("is_edge").select(*keys, F.col("at").alias("edge"), (F.col("next_") - F.col("at")).alias("distance"))


def timed(df: DataFrame) -> float:
    """Seconds to compute a DataFrame into the no-op sink; load and cache its input first."""
    began = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began


def throughput(n_bytes: int, seconds: float) -> float:
    return n_bytes / seconds / 1e6


def speedup(seconds: float, base_seconds: float) -> float:
    return base_seconds / seconds


def efficiency(gain: float, cores: int) -> float:
    """Above 1: superlinear."""
    return gain / cores


def imbalance(task_seconds: list[float]) -> float:
    """Largest over mean task time before the barrier."""
    return max(task_seconds) / (sum(task_seconds) / len(task_seconds)) if task_seconds else 1.0
