"""Scratch tables: Parquet folders below ``spark.checkpoint.dir``, the folder that a cluster shares between driver and executors."""

from __future__ import annotations

import atexit
import tempfile
import time
import uuid
from contextlib import contextmanager
from functools import lru_cache

from pyspark.sql import DataFrame, SparkSession

#: Seconds between the rounds of a sweep.
SETTLE_S = 0.3
#: Rounds of a sweep at most.
ROUNDS = 20


def scratch_dir(spark: SparkSession) -> str:
    """The shared folder named by the session, or (unset, local runs only) a temporary one."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if found:
        return found.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
    return _own_dir()


@lru_cache(maxsize=1)
def _own_dir() -> str:
    return f"file://{tempfile.mkdtemp(prefix='chunkflow-')}"


class Scratch:
    """Parquet tables of one operator run; ``drop`` removes a table that no later step reads.

    What an operator returns still reads its tables, so they go at the end of the enclosing ``scratch_scope``, or else when the driver ends."""

    scopes: list[list[Scratch]] = []

    def __init__(self, spark: SparkSession, tag: str):
        self.spark, self.root = spark, f"{scratch_dir(spark)}/{tag}-{uuid.uuid4().hex}"
        self.shuffles: set[int] = set()
        if Scratch.scopes:
            Scratch.scopes[-1].append(self)
        else:
            atexit.register(self._last)

    def _last(self) -> None:
        if self.spark.sparkContext._jsc is not None and not self.spark.sparkContext._jsc.sc().isStopped():
            self.clear()

    def keep(self, df: DataFrame, name: str) -> DataFrame:
        path, before = f"{self.root}/{name}", self._registered()
        df.write.mode("overwrite").option("compression", "zstd").parquet(path)
        self.shuffles |= self._registered() - before
        return self.spark.read.schema(df.schema).parquet(path)

    def clear(self) -> None:
        self.drop("")

    def drop(self, name: str) -> None:
        jvm = self.spark._jvm
        path = jvm.org.apache.hadoop.fs.Path(f"{self.root}/{name}".rstrip("/"))
        path.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(path, True)

    def _registered(self) -> set[int]:
        """Numbers of the shuffles whose files are kept."""
        ids = self.spark._jsc.sc().env().mapOutputTracker().shuffleStatuses().keysIterator().mkString(",")
        return {int(i) for i in ids.split(",") if i}

    def sweep(self) -> None:
        """Let the driver's collector see finished shuffles, whose files it then removes, in two rounds at least. What holds the last job's shuffles goes first, and how long that takes varies: rounds go on until those of the tables kept here are gone."""
        for k in range(ROUNDS):
            self.spark._jvm.System.gc()
            time.sleep(SETTLE_S)
            self.shuffles &= self._registered()
            if k and not self.shuffles:
                break


@contextmanager
def scratch_scope():
    """All scratch tables that are made inside are removed at the end: what is kept must be written by then."""
    Scratch.scopes.append(made := [])
    try:
        yield
    finally:
        Scratch.scopes.pop()
        for s in made:
            s.clear()
