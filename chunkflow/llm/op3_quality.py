"""Quality probability of whole texts by a byte-level convolutional network.

Overlapping chunks cover every byte. A chunk's features are learned filters of several widths, pooled by their maximum over the chunk. They are pooled over
the chunks of the text (maximum, mean and minimum of each filter, and of the network's own log odds) and a logistic layer combines them into one probability.
Nothing but the filters sees the text: no counts, lengths or hand-made measures. Network and layer are fitted in numpy on a bounded sample.

Nulls: a null or empty text is one chunk of padding and gets a score like any other; with nothing to learn from, all scores are 0.5. Null or
repeated ids stay rows. An empty table gives no rows. Extra columns are ignored.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .bytecnn import WINDOW, ByteCnn, by_blocks, cut, sum_by, windows
from .common import crc_bucket, frugal, table, text_buffer
from .sampling import labelled_texts

#: Bound of the training sample: texts of each label; and chunks of a text that the network is trained on.
PER_LABEL, CHUNKS_PER_TEXT = 1500, 3
STRIDE, BLOCK, CUTOFF = 200, 1024, 0.7
WIDTHS, FILTERS, BATCH, LEAST_STEPS = (3, 5, 8), 16, 128, 400


@dataclass
class QualityModel:
    net: ByteCnn
    weights: np.ndarray
    center: np.ndarray
    scale: np.ndarray

    def features(self, raw: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        """Pooled filters of each text."""
        start, owner = windows(raw, offsets, stride=STRIDE)
        end, n = offsets[1:][owner], len(offsets) - 1
        h = np.concatenate([self.net.pooled(cut(raw, start[s], end[s])) for s in by_blocks(len(start), BLOCK)])
        out = self.net.params["out"]
        h = np.column_stack([h, h @ (out[:, 1] - out[:, 0])])
        first = np.searchsorted(owner, np.arange(n))
        count = np.bincount(owner, minlength=n)[:, None]
        return np.column_stack([np.maximum.reduceat(h, first, axis=0), np.add.reduceat(h, first, axis=0) / count, np.minimum.reduceat(h, first, axis=0)])

    def score(self, raw: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        f = np.clip((self.features(raw, offsets) - self.center) / self.scale, -8, 8)
        return 1 / (1 + np.exp(-np.clip(f @ self.weights[1:] + self.weights[0], -30, 30)))


def logistic(f: np.ndarray, y: np.ndarray, ridge: float = 3.0, steps: int = 25) -> np.ndarray:
    """Ridge logistic regression by Newton steps; the first weight is the intercept."""
    a = np.column_stack([np.ones(len(f)), f])
    w = np.zeros(a.shape[1])
    for _ in range(steps):
        p = 1 / (1 + np.exp(-np.clip(a @ w, -30, 30)))
        h = (a * (p * (1 - p) + 1e-6)[:, None]).T @ a + ridge * np.eye(len(w))
        w += np.linalg.solve(h, a.T @ (y - p) - ridge * w)
    return w


def train(samples: list[tuple], seed: int = 1) -> QualityModel | None:
    if len({s[2] for s in samples}) < 2:
        return None
    r = np.random.default_rng(seed)
    xs, ys = [], []
    texts = [np.frombuffer(s[1].encode("utf-8"), np.uint8) for s in samples]
    label = np.array([int(s[2]) for s in samples])
    for raw, y in zip(texts, label):
        start, _ = windows(raw, np.array([0, len(raw)]), stride=STRIDE)
        start = start[r.permutation(len(start))[:CHUNKS_PER_TEXT]]
        xs.append(cut(raw, start, np.full(len(start), len(raw))))
        ys += [y] * len(start)
    x, y = np.concatenate(xs), np.array(ys)
    weight = (len(y) / (2 * np.maximum(np.bincount(y, minlength=2), 1)))[y]
    epochs = max(6, -(-LEAST_STEPS * BATCH // len(x)))  # a small sample is shown more often
    net = ByteCnn(2, widths=WIDTHS, filters=FILTERS, seed=seed).fit(x, y, weight=weight, epochs=epochs, batch=BATCH)
    raw = np.concatenate(texts) if texts else np.zeros(0, np.uint8)
    offsets = np.r_[0, np.cumsum([len(t) for t in texts])]
    blank = QualityModel(net, np.zeros(0), np.zeros(0), np.ones(0))
    f = blank.features(raw, offsets)
    center, scale = f.mean(0), f.std(0) + 1e-6
    return QualityModel(net, logistic(np.clip((f - center) / scale, -8, 8), label), center, scale)


def score(docs: DataFrame, model: QualityModel | None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id and score (probability of label 1) of every row."""
    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"))
    kind = rows.schema["id"].dataType.simpleString()

    def mapper(batches):
        for batch in batches:
            if batch.num_rows:
                raw, offsets = text_buffer(batch.column("text"))
                p = np.full(batch.num_rows, 0.5) if model is None else model.score(raw, offsets)
                yield pa.RecordBatch.from_arrays([batch.column("id"), pa.array(p, pa.float64())], ["id", "score"])

    return rows.mapInArrow(frugal(mapper), f"id {kind}, score double").withColumnRenamed("id", id_col)


def held_out(column: str = "doc_id"):
    return F.coalesce(crc_bucket(F.col(column), 4) == 2, F.lit(False))


def op3_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    model = train(labelled_texts(docs, labels, F.col("quality"), ~held_out(), PER_LABEL))
    return score(docs, model).select("doc_id", held_out().alias("held_out"), "score", (F.col("score") >= CUTOFF).cast("int").alias("predicted"))
