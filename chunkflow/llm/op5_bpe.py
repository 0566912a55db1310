"""Byte-level BPE encoding and decoding of a table of texts.

A narrow Arrow mapper: no shuffle, one pass. The vocabulary is read by every worker from its installed path and kept for the worker's life.

Nulls: a null text counts as empty (no ids, empty decoding). Ids may be null or repeat; rows stay rows. Very long
texts are split by the pattern as a whole and encoded in slices of pieces. An empty table gives no rows. Extra columns are ignored.
"""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .bpe import codec
from .common import frugal, table

VOCABULARY = "byte_bpe_multi_50k.tiktoken"


def _tokenizer(name_or_path: str):
    from chunkflow import _tokenizer_assets

    return codec(name_or_path if "/" in name_or_path else _tokenizer_assets.path(name_or_path), _tokenizer_assets.PATTERN)


def encode(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", vocabulary: str = VOCABULARY) -> DataFrame:
    """id, ids (packed little-endian 32-bit), decoded (the bytes that the ids stand for)."""
    rows = docs.select(F.col(id_col).alias("id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    kind = rows.schema["id"].dataType.simpleString()

    def mapper(batches):
        tok = _tokenizer(vocabulary)
        for batch in batches:
            # a few rows at a time bounds the worker's memory by the longest texts
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                ids = [tok.encode(t) for t in part.column("text").to_pylist()]
                yield pa.RecordBatch.from_arrays([part.column("id"), pa.array(ids, pa.binary()), pa.array([tok.decode(x) for x in ids], pa.binary())], ["id", "ids", "decoded"])

    return rows.mapInArrow(frugal(mapper, "bpe"), f"id {kind}, ids binary, decoded binary")


def decode(encoded: DataFrame, vocabulary: str = VOCABULARY) -> DataFrame:
    """id and text of packed ids; bytes that are no UTF-8 become the replacement character."""
    kind = encoded.schema["id"].dataType.simpleString()

    def mapper(batches):
        tok = _tokenizer(vocabulary)
        for batch in batches:
            texts = [tok.decode(x or b"").decode("utf-8", "replace") for x in batch.column("ids").to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("id"), pa.array(texts, pa.string())], ["id", "text"])

    return encoded.select("id", "ids").mapInArrow(frugal(mapper, "bpe"), f"id {kind}, text string")


def digests(docs: DataFrame) -> DataFrame:
    return encode(docs).select(
        F.col("id").alias("doc_id"), (F.length("ids") / 4).cast("long").alias("n_tokens"), F.sha2("ids", 256).alias("ids_sha256"), F.sha2("decoded", 256).alias("decoded_sha256")
    )


def op5_bpe_round_trip(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digests(table(spark, sf_dir, "documents"))
