"""Cores of a server shared among chunking jobs: one core each, evenly, or by priority."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

POLICIES = ("single", "even", "priority")


def allocate(jobs: DataFrame, cores: int, policy: str) -> DataFrame:
    """jobs (job, weight) -> job, weight, cores. Shares are rounded by largest remainder; ties go to the smaller job name.

    ``single`` gives one core to as many jobs as there are cores; the other policies divide all cores by equal or by given weights. At most ``cores`` jobs get a core by rank, so
    the rank is a top-k of ``cores`` rows; the sums are plain aggregates. Job names must differ and not be null."""
    if policy not in POLICIES:
        raise ValueError(f"unknown policy {policy}")
    jobs = jobs.select("job", "weight")
    if policy == "single":
        parts, order, spare = jobs.withColumn("whole_", F.lit(0).cast("long")), (F.desc("weight"), "job"), F.lit(cores)
    else:
        parts = jobs.withColumn("w_", F.lit(1).cast("long") if policy == "even" else F.col("weight").cast("long"))
        total = parts.agg(F.sum("w_").alias("total_"))
        parts = parts.join(F.broadcast(total)).withColumn("whole_", F.floor((F.col("w_") * cores) / F.col("total_")).cast("long"))
        parts = parts.withColumn("left_", F.round(F.col("w_") * cores / F.col("total_") - F.col("whole_"), 9))
        order, spare = (F.desc("left_"), F.desc("weight"), "job"), None
    top = parts.orderBy(*order).limit(cores)  # the remainders add up to less than one core a job, and to ``cores`` at most
    ranked = top.withColumn("rank_", F.row_number().over(Window.partitionBy(F.lit(1)).orderBy(*order)))
    if spare is None:
        ranked = ranked.join(F.broadcast(parts.agg((F.lit(cores) - F.sum("whole_")).alias("spare_"))))
    else:
        ranked = ranked.withColumn("spare_", spare)
    lucky = ranked.where("rank_ <= spare_").select("job", F.lit(1).cast("long").alias("more_"))
    return parts.join(F.broadcast(lucky), "job", "left").select("job", "weight", (F.col("whole_") + F.coalesce("more_", F.lit(0))).cast("long").alias("cores"))
