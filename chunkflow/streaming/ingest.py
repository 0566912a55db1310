"""Deduplication of arriving chunks, ingestion into a store, event-time windows and joins of streams."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.candidates import candidates
from ..spec import ChunkSpec


def stage1_stream(pieces: DataFrame, spec: ChunkSpec) -> DataFrame:
    """Stage 1 on pieces that carry their halo (columns base, body): stateless, so the same operator as in batch."""
    return candidates(pieces, spec)


def dedup_within(fps: DataFrame, ts: str, delay: str) -> DataFrame:
    """First copies only, with state bounded by the watermark."""
    return fps.withWatermark(ts, delay).dropDuplicatesWithinWatermark(["fp"])


def ingest_batch(store_path: str):
    """A ``foreachBatch`` function: chunks that the store lacks are written below the batch's number, so a replayed batch overwrites itself."""

    def write(batch: DataFrame, batch_id: int) -> None:
        spark: SparkSession = batch.sparkSession
        fresh = batch.groupBy("fp").agg(F.first("data").alias("data"))
        try:
            have = spark.read.parquet(store_path).where(F.col("batch") != batch_id).select("fp")
            fresh = fresh.join(have, "fp", "left_anti")
        except Exception as e:  # the first batch finds no store
            if "PATH_NOT_FOUND" not in str(e) and "UNABLE_TO_INFER_SCHEMA" not in str(e):
                raise
        fresh.write.mode("overwrite").parquet(f"{store_path}/batch={batch_id}")

    return write


def tumbling(events: DataFrame, ts: str, width: str, value) -> DataFrame:
    return _windowed(events, F.window(ts, width), value)


def sliding(events: DataFrame, ts: str, width: str, slide: str, value) -> DataFrame:
    return _windowed(events, F.window(ts, width, slide), value)


def session(events: DataFrame, ts: str, gap: str, key: str, value) -> DataFrame:
    s = F.session_window(ts, gap)
    return events.groupBy(s.alias("w"), key).agg(F.count("*").alias("pieces"), F.sum(value).alias("bytes")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), key, "pieces", "bytes")


def _windowed(events: DataFrame, window, value) -> DataFrame:
    return events.groupBy(window.alias("w")).agg(F.count("*").alias("pieces"), F.sum(value).alias("bytes")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "pieces", "bytes")


def with_jobs(pieces: DataFrame, jobs: DataFrame, key: str) -> DataFrame:
    """Pieces with their job's settings (stream-static join)."""
    return pieces.join(jobs, key)


def job_spans(starts: DataFrame, ends: DataFrame, key: str, within: str, delay: str) -> DataFrame:
    """Start and end marks of jobs, joined within a time bound (stream-stream join): key, started, ended."""
    a = starts.select(key, F.col("ts").alias("started")).withWatermark("started", delay)
    b = ends.select(F.col(key).alias("key_"), F.col("ts").alias("ended")).withWatermark("ended", delay)
    return a.join(b, F.expr(f"{key} = key_ AND ended >= started AND ended <= started + INTERVAL {within}")).drop("key_")
