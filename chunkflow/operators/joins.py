"""Joins under skew, and jobs side by side."""

from __future__ import annotations

from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor

from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def salted_join(left: DataFrame, right: DataFrame, key: str, salts: int = 16) -> DataFrame:
    """Inner equi join whose hot keys are spread: rows of ``left`` take one of ``salts`` numbers by their content, rows of ``right`` (one or few a key) are repeated for each.

    No row is dropped; null keys match nothing, as in any equi join. Right should be the side without hot keys: it is read ``salts`` times over."""
    rest = [c for c in left.columns if c != key]
    a = left.withColumn("salt_", F.pmod(F.xxhash64(*rest), F.lit(salts)).cast("int") if rest else F.lit(0))
    b = right.withColumn("salt_", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return a.join(b, [key, "salt_"]).drop("salt_")


def side_by_side(spark: SparkSession, jobs: dict[str, Callable[[], object]], cores: int | None = None) -> dict[str, object]:
    """Runs jobs at once, each in a scheduler pool of its name, and returns their results: while one waits for its selection task, others use the free cores.

    How cores are shared is the scheduler's: pools share evenly, or by their weights, where the session was started in fair mode; in order of arrival otherwise. The first error is raised."""
    with ThreadPoolExecutor(max_workers=max(1, min(len(jobs), cores or spark.sparkContext.defaultParallelism))) as pool:

        def run(name: str, job: Callable[[], object]):
            spark.sparkContext.setLocalProperty("spark.scheduler.pool", name)
            try:
                return job()
            finally:
                spark.sparkContext.setLocalProperty("spark.scheduler.pool", None)

        futures = {name: pool.submit(inheritable_thread_target(spark)(run), name, job) for name, job in jobs.items()}
        return {name: f.result() for name, f in futures.items()}
