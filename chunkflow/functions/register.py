"""SQL surface: chunking functions, a table function, a grouped aggregate, and the ranged source."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..operators.select import _chunk_columns, cuts_sparse
from ..rollhash.kernels import match_ends
from ..schemas import CHUNK_FIELDS
from ..sources.byte_ranges import ByteRanges
from ..spec import ChunkSpec

_LONGS = T.ArrayType(T.LongType())


def _spec(least: int, avg: int, most: int, window: int) -> ChunkSpec:
    import warnings

    with warnings.catch_warnings():
        warnings.simplefilter("ignore")
        return ChunkSpec(int(least), int(avg), int(most), window=int(window))


@F.pandas_udf(_LONGS)
def cdc_candidates(payload: pd.Series, avg: pd.Series, window: pd.Series) -> pd.Series:
    """All matching window ends of a payload."""
    return pd.Series([None if p is None else match_ends(bytes(p), _spec(1, a, a * 64, w)).tolist() for p, a, w in zip(payload, avg, window)])


@F.pandas_udf(_LONGS)
def cdc_cuts(payload: pd.Series, least: pd.Series, avg: pd.Series, most: pd.Series, window: pd.Series) -> pd.Series:
    """Cut ends of a payload."""
    out = []
    for p, lo, a, hi, w in zip(payload, least, avg, most, window):
        if p is None:
            out.append(None)
            continue
        spec = _spec(lo, a, hi, w)
        out.append([int(x) for x in cuts_sparse(match_ends(bytes(p), spec), len(p), spec)])
    return pd.Series(out)


@F.udtf(returnType=T.StructType(CHUNK_FIELDS))
class CdcChunks:
    """SELECT .. FROM streams, LATERAL cdc_chunks(payload, min, avg, max, window)."""

    def eval(self, payload, least: int, avg: int, most: int, window: int):
        if payload:
            spec = _spec(least, avg, most, window)
            at = match_ends(bytes(payload), spec)
            cuts = [int(c) for c in cuts_sparse(at, len(payload), spec)]
            cols = [c.to_pylist() for c in _chunk_columns(cuts, at, len(payload), spec)]
            yield from zip(*cols)


@F.pandas_udf(T.DoubleType())
def dedup_ratio_agg(fp: pd.Series, size: pd.Series) -> float:
    """Ratio of a group that fits a task; the two-level form in ``operators.dedup`` has no such bound."""
    return float(size.sum()) / float(size.groupby(fp).max().sum()) if len(fp) else float("nan")


def register(spark: SparkSession) -> None:
    spark.udf.register("cdc_candidates", cdc_candidates)
    spark.udf.register("cdc_cuts", cdc_cuts)
    spark.udf.register("dedup_ratio_agg", dedup_ratio_agg)
    spark.udtf.register("cdc_chunks", CdcChunks)
    spark.dataSource.register(ByteRanges)


__all__ = ["CdcChunks", "cdc_candidates", "cdc_cuts", "dedup_ratio_agg", "register"]
