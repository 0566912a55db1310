"""Sinks of the chunk store and of recipes."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession


def write_store(chunks: DataFrame, path: str, mode: str = "append") -> None:
    """fp, data, fp_prefix rows, laid out by prefix so that later ingestion reads only the prefixes it needs."""
    chunks.repartition("fp_prefix").write.mode(mode).partitionBy("fp_prefix").parquet(path)


def write_recipes(recipe: DataFrame, path: str, mode: str = "append") -> None:
    parts = [c for c in ("dataset", "version") if c in recipe.columns]
    recipe.write.mode(mode).partitionBy(*parts).parquet(path)


def read_store(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path)


def write_bucketed(index: DataFrame, name: str, buckets: int) -> None:
    """An index table bucketed by fingerprint: ingestion then joins without shuffling the index."""
    index.write.mode("overwrite").bucketBy(buckets, "fp").sortBy("fp").saveAsTable(name)
