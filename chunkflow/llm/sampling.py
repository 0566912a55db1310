"""Bounded, seeded samples of labelled texts for the classifiers."""

from __future__ import annotations

import warnings

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Bound of the label values that a classifier can learn; beyond it the rarest are left out, with a warning.
MAX_CLASSES = 1000


def labelled_texts(docs: DataFrame, labels: DataFrame | None, label: Column, learn_from: Column, per_class: int, max_classes: int = MAX_CLASSES) -> list[tuple]:
    """(doc_id, text, label) of about ``per_class`` rows of each class, at most twice that.

    Rows are taken by a seeded digest of the id against a rate per class, so that the choice is the same wherever rows lie. Only the ids and
    labels are counted; texts are read for the sampled ids alone. An id counts once: of its labels the least, of its texts the least."""
    marks = (docs if labels is None else labels).where(learn_from).select("doc_id", label.cast("string").alias("label")).where("label is not null and doc_id is not null")
    marks = marks.groupBy("doc_id").agg(F.min("label").alias("label"))
    marks = marks.withColumn("u", F.conv(F.substring(F.md5(F.concat(F.lit("s:"), F.col("doc_id").cast("string")).cast("binary")), 1, 8), 16, 10).cast("double") / float(1 << 32))
    sizes = marks.groupBy("label").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "label").limit(max_classes + 1).collect()
    if len(sizes) > max_classes:
        warnings.warn(f"more than {max_classes} classes; the rarest are not learned", stacklevel=2)
    counts = {r["label"]: r["n"] for r in sizes[:max_classes]}
    if not counts:
        return []
    # one lookup, so that the plan does not grow with the number of classes
    rates = F.create_map(*(x for name, n in counts.items() for x in (F.lit(name), F.lit(per_class / n))))
    picked = marks.where(F.col("u") < F.coalesce(F.element_at(rates, F.col("label")), F.lit(0.0))).orderBy("u", "doc_id").limit(2 * per_class * len(counts))
    rows = docs.where("doc_id is not null").select("doc_id", F.coalesce("text", F.lit("")).alias("text")).join(F.broadcast(picked.select("doc_id", "label")), "doc_id")  # the bound is the sample's
    one = rows.groupBy("doc_id", "label").agg(F.min("text").alias("text"))
    return sorted((r["doc_id"], r["text"], r["label"]) for r in one.collect())
