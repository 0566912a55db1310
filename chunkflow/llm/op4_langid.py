"""Language identification by a byte convolutional network.

Filters of several widths slide over fixed-length windows of UTF-8 bytes, are pooled by their maximum and end in a softmax; a text's
answer is the softmax of the mean logits over windows that cover all its bytes. Training runs in numpy on the driver,
on a bounded sample (``PER_LANGUAGE`` texts of each language); application is one narrow Arrow pass.

Nulls: ``und`` with score 0 if the text is null or has no letter; so is every text if there is nothing to learn from. Null or repeated ids
stay rows. An empty table gives no rows. Extra columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .bytecnn import WINDOW, ByteCnn, by_blocks, cut, sum_by, windows
from .common import crc_bucket, frugal, table, text_buffer
from .sampling import labelled_texts

#: Bound of the training sample: texts of each language, and windows of each text.
PER_LANGUAGE, WINDOWS_PER_TEXT = 500, 4
BLOCK = 1024
BATCH, LEAST_STEPS = 128, 300


def train(samples: list[tuple], seed: int = 1) -> tuple[ByteCnn, list[str]] | None:
    """A network and its languages from (id, text, language) rows."""
    names = sorted({s[2] for s in samples})
    if not names:
        return None
    r = np.random.default_rng(seed)
    xs, ys = [], []
    for _, text, lang in samples:
        if not any(c.isalpha() for c in text):
            continue
        raw = np.frombuffer(text.encode("utf-8"), np.uint8)
        start, _ = windows(raw, np.array([0, len(raw)]), stride=WINDOW // 2)
        start = start[r.permutation(len(start))[:WINDOWS_PER_TEXT]]
        xs.append(cut(raw, start, np.full(len(start), len(raw))))
        ys += [names.index(lang)] * len(start)
    if not xs:
        return None
    x, y = np.concatenate(xs), np.array(ys)
    # short texts are few, so windows are also shown cut short
    short = r.random(len(x)) < 0.25
    x[short] = np.where(np.arange(WINDOW) < r.integers(12, 120, short.sum())[:, None], x[short], 0)
    weight = (len(y) / (len(names) * np.maximum(np.bincount(y, minlength=len(names)), 1)))[y]
    epochs = max(5, -(-LEAST_STEPS * BATCH // len(x)))  # a small sample is shown more often, or its scores would stay near chance
    return ByteCnn(len(names), widths=(3, 5), filters=16).fit(x, y, weight=weight, epochs=epochs, batch=BATCH), names


def predict(docs: DataFrame, model: tuple[ByteCnn, list[str]] | None, id_col: str = "doc_id", text_col: str = "text", carry: list[str] | None = None) -> DataFrame:
    """id, lang_pred and score of every row; or, in place of the id, the columns of ``carry`` (inside one struct column ``row``)."""
    kept = F.col(id_col).alias("id") if carry is None else F.struct(*(F.col(f"`{c}`") for c in carry)).alias("id")
    # a carried text crosses to Python once, as part of the struct
    inside = carry.index(text_col) if carry and text_col in carry else None
    rows = docs.select(kept, *([] if inside is not None else [F.col(text_col).alias("text")]), F.coalesce(F.col(text_col).rlike(r"\p{L}"), F.lit(False)).alias("lettered"))
    shape = T.StructType([T.StructField("id", rows.schema["id"].dataType), T.StructField("lang_pred", T.StringType()), T.StructField("score", T.DoubleType())])

    def mapper(batches):
        for batch in batches:
            n = batch.num_rows
            if not n:
                continue
            lettered = batch.column("lettered").to_numpy(zero_copy_only=False).astype(bool)
            if model is None:
                best, score = np.full(n, "und", object), np.zeros(n)
            else:
                net, names = model
                raw, offsets = text_buffer(batch.column("id").field(inside) if inside is not None else batch.column("text"))
                start, owner = windows(raw, offsets)
                end = offsets[1:][owner]
                z = np.concatenate([net.logits(cut(raw, start[s], end[s])) for s in by_blocks(len(start), BLOCK)])
                mean = sum_by(owner, z, n) / np.bincount(owner, minlength=n)[:, None]
                q = np.exp(mean - mean.max(1, keepdims=True))
                q /= q.sum(1, keepdims=True)
                best = np.where(lettered, np.array(names, object)[q.argmax(1)], "und")
                score = np.where(lettered, q.max(1), 0.0)
            yield pa.RecordBatch.from_arrays([batch.column("id"), pa.array(best.tolist(), pa.string()), pa.array(score.astype(float), pa.float64())], ["id", "lang_pred", "score"])

    return rows.mapInArrow(frugal(mapper), shape).withColumnRenamed("id", id_col if carry is None else "row")


def held_out(column: str = "doc_id"):
    return F.coalesce(crc_bucket(F.col(column), 4) == 2, F.lit(False))


def learn(docs: DataFrame, per_language: int = PER_LANGUAGE):
    return train(labelled_texts(docs, None, F.col("lang"), ~held_out(), per_language))


def op4_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return predict(docs, learn(docs)).select("doc_id", held_out().alias("held_out"), "lang_pred", "score")
