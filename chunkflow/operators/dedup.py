"""Fingerprints, the chunk index, ingestion, recipes, restore and garbage."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..schemas import keys_of, with_keys


def fingerprint(with_data: DataFrame, algo: str = "sha1") -> DataFrame:
    """chunks with ``fp`` (hex) in place of their bytes."""
    rest = [c for c in with_data.columns if c != "data"]
    return with_data.select(*rest, (F.sha1("data") if algo == "sha1" else F.sha2("data", 256)).alias("fp"))


def _order(fps: DataFrame) -> list:
    return [F.col(c) for c in (*keys_of(fps), "start")]


def build_index(fps: DataFrame) -> DataFrame:
    """fp, len, first_stream, first_start, refs: one row per distinct chunk. Partial aggregation absorbs hot chunks (zero blocks)."""
    order = F.struct(*(F.col(c) for c in ("version",) if c in fps.columns), *(F.col(c) for c in ("stream_id", "start")))
    return fps.groupBy("fp").agg(F.max("len").alias("len"), F.min(order).alias("first"), F.count("*").alias("refs")).select(
        "fp", "len", F.col("first.stream_id").alias("first_stream"), F.col("first.start").alias("first_start"), "refs"
    )


def dedup_ratio(fps: DataFrame, by: list[str] | None = None) -> DataFrame:
    """Original over stored bytes. Two-level aggregation: per distinct chunk, then per group."""
    by = by or []
    unique = fps.groupBy(*by, "fp").agg(F.max("len").alias("len"), F.count("*").alias("refs"))
    total = F.sum(F.col("len") * F.col("refs"))
    return unique.groupBy(*by).agg(
        F.sum("refs").alias("chunks"), F.count("*").alias("unique_chunks"), total.alias("bytes"), F.sum("len").alias("stored_bytes"), F.round(total / F.sum("len"), 6).alias("ratio")
    )


def ingest(new: DataFrame, index: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(chunks to store, the new index, the recipes) of a further generation."""
    fresh = build_index(new).join(index.select("fp"), "fp", "left_anti")
    seen = new.groupBy("fp").agg(F.count("*").alias("more"))
    kept = index.join(seen, "fp", "left").select("fp", "len", "first_stream", "first_start", (F.col("refs") + F.coalesce("more", F.lit(0))).alias("refs"))
    return fresh, kept.unionByName(fresh), recipes(new)


def recipes(fps: DataFrame) -> DataFrame:
    return fps.select(*keys_of(fps), "chunk_no", "fp")


def store(fps_with_data: DataFrame) -> DataFrame:
    """fp -> data of distinct chunks, with the prefix that the store is partitioned by."""
    return fps_with_data.groupBy("fp").agg(F.first("data").alias("data")).withColumn("fp_prefix", F.substring("fp", 1, 2))


def restore(recipe: DataFrame, chunk_store: DataFrame) -> DataFrame:
    """keys and payload of streams that fit a row, rebuilt from a recipe and the store. Each chunk is copied once."""
    keys = keys_of(recipe)
    met = recipe.join(chunk_store.select("fp", "data"), "fp").select(*keys, F.col("chunk_no").cast("long").alias("at"), "data")

    def join(group: pa.Table) -> pa.Table:
        ordered = group.sort_by("at")
        return pa.Table.from_arrays([*(ordered.column(k).slice(0, 1) for k in keys), pa.array([b"".join(ordered.column("data").to_pylist())], pa.binary())], [*keys, "payload"])

    return met.groupBy(*keys).applyInArrow(join, with_keys(recipe, [T.StructField("payload", T.BinaryType())]))


def restore_ranges(recipe: DataFrame, chunk_store: DataFrame, range_bytes: int = 64 << 20) -> DataFrame:
    """keys, start and payload of pieces of at most ``range_bytes`` plus a chunk, for streams of any size: no row or task holds a stream. The recipe has ``start``.

    Pieces in the order of ``start`` are the stream; a chunk belongs to the range that it starts in."""
    keys = keys_of(recipe)
    met = recipe.join(chunk_store.select("fp", "data"), "fp").select(*keys, "start", "data", F.expr(f"start div {int(range_bytes)}L").alias("range_"))

    def join(group: pa.Table) -> pa.Table:
        ordered = group.sort_by("start")
        return pa.Table.from_arrays([*(ordered.column(k).slice(0, 1) for k in [*keys, "start"]), pa.array([b"".join(ordered.column("data").to_pylist())], pa.binary())], [*keys, "start", "payload"])

    return met.groupBy(*keys, "range_").applyInArrow(join, with_keys(recipe, [T.StructField("start", T.LongType()), T.StructField("payload", T.BinaryType())]))


def garbage(index: DataFrame, live: DataFrame) -> DataFrame:
    """Index rows that no live recipe names."""
    return index.join(live.select("fp").distinct(), "fp", "left_anti")


def stored_or_reference(fps: DataFrame) -> DataFrame:
    """Whether a chunk is the first copy (stored) or a reference to it. The first place of each fingerprint is aggregated, so a hot one is not sorted in one task."""
    place = F.struct(*_order(fps))
    first = fps.groupBy("fp").agg(F.min(place).alias("first_"))
    return fps.join(first, "fp").withColumn("stored", place.eqNullSafe(F.col("first_"))).drop("first_").select(*fps.columns, "stored")


def share_matrix(fps: DataFrame, by: str) -> DataFrame:
    """Bytes that two groups share: (a, b, shared_bytes, shared_chunks), a < b; null groups are left out.

    Chunks that are held by the same groups are added up first, so pairs are made once per set of groups and not once per chunk."""
    held = fps.where(F.col(by).isNotNull()).groupBy("fp", F.col(by).alias("g")).agg(F.max("len").alias("len"))
    marks = [F.bit_xor(F.xxhash64("g")).alias("m1"), F.sum(F.xxhash64(F.lit(1), "g").cast("decimal(38,0)")).alias("m2"), F.count("*").alias("m3")]
    sets = held.groupBy("fp").agg(*marks, F.max("len").alias("len"), F.min("g").alias("least")).where("m3 > 1")
    key = ["m1", "m2", "m3"]
    weights = sets.groupBy(*key).agg(F.sum("len").alias("bytes"), F.count("*").alias("chunks"), F.min("fp").alias("fp"))
    members = held.select("fp", "g").join(weights, "fp")  # one chunk stands for all of its set
    other = members.select("fp", F.col("g").alias("b"))
    return members.withColumnRenamed("g", "a").join(other, "fp").where("a < b").groupBy("a", "b").agg(F.sum("bytes").alias("shared_bytes"), F.sum("chunks").alias("shared_chunks"))
