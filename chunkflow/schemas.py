"""Column layouts shared by the operators."""

from __future__ import annotations

from pyspark.sql import types as T

#: Columns that name a stream; every operator takes those of them that its input has.
STREAM_KEYS = ("dataset", "version", "stream_id")

CHUNK_FIELDS = [
    T.StructField("chunk_no", T.IntegerType()), T.StructField("start", T.LongType()), T.StructField("end", T.LongType()),
    T.StructField("len", T.LongType()), T.StructField("cut_kind", T.StringType()),
]


def keys_of(df) -> list[str]:
    return [k for k in STREAM_KEYS if k in df.columns]


def with_keys(df, fields: list[T.StructField]) -> T.StructType:
    return T.StructType([df.schema[k] for k in keys_of(df)] + fields)
