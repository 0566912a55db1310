import re

from pyspark.sql import functions as F

import corpus_pipeline as pipeline
from chunkflow.llm.op4_langid import learn, predict
from test_corpus_ops import brute_near, words  # the brute-force forms

SF = "/root/testdata/sf0.001"


def test_stages_equal_brute_force(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text", "lang", "source", "n_chars")
    rows = {r.doc_id: r for r in docs.collect()}
    step = pipeline.language(spark, docs, SF)
    kept = {r.doc_id for r in step.collect()}
    lettered = {i for i, r in rows.items() if r.text and re.search(r"[^\W\d_]", r.text)}
    scores = {r.doc_id: r.score for r in predict(docs, learn(docs)).collect()}
    assert kept == {i for i, x in scores.items() if x >= pipeline.LEAST_SCORE} <= lettered and len(kept) >= 0.99 * len(lettered)
    assert step.columns == docs.columns
    least = {}
    for i in sorted(kept):
        least.setdefault(re.sub("[\x20\x09-\x0d]+", " ", rows[i].text), i)
    step = pipeline.exact(spark, docs.where(F.col("doc_id").isin(sorted(kept))), SF)
    assert sorted(r.doc_id for r in step.collect()) == sorted(least.values()) and step.columns == docs.columns
    want = brute_near([(i, rows[i].text) for i in least.values()], 5)
    step = pipeline.near(spark, docs.where(F.col("doc_id").isin(sorted(least.values()))), SF)
    assert sorted(r.doc_id for r in step.collect()) == sorted({c for _, c in want.values()})
    total = sum(len(words(rows[r.doc_id].text)) for r in step.collect())
    mixed = pipeline.mixed(spark, step, SF)
    assert mixed.columns == docs.columns
    got = sum(len(words(r.text)) for r in mixed.collect())
    assert 0.9 * total < got <= total
    assert [n for n, _ in pipeline.STAGES] == ["language", "exact", "near", "mix", "tokens"]


def test_language_is_decided_by_the_model(spark, documents):
    train = [(i, " ".join(("the and of with house" if i % 2 else "der und von mit haus").split() * 12), "en" if i % 2 else "de") for i in range(80)]
    unsure, none = "the and der und of with von mit " * 8, "12 34 !!"
    df = documents([*train, (900, unsure), (901, none), (902, None)])
    score = {r.doc_id: r.score for r in predict(df, learn(df)).collect()}
    kept = {r.doc_id for r in pipeline.language(spark, df, SF).collect()}
    assert kept == {i for i, x in score.items() if x >= pipeline.LEAST_SCORE} >= {r[0] for r in train} and not kept & {901, 902}
    alone = spark.createDataFrame([(1, "no language is known here", None), (2, "..", None), (3, None, None)], "doc_id long, text string, lang string")
    assert [r.doc_id for r in pipeline.language(spark, alone, SF).collect()] == [1]  # nothing to learn from


def test_run_and_edges(spark, documents):
    out = pipeline.run(spark, SF)
    assert out.count() > 0 and out.columns[:4] == ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"]
    edge = documents([(1, None), (2, ""), (None, "some words here"), (3, "same row text"), (3, "same row text"), (4, "long " * 40_000)]).withColumn("keep_id", F.lit("clash")).withColumn("times_", F.lit(None).cast("string")).withColumn("row_", F.lit(3)).withColumn("Copy_", F.lit(4)).withColumn("lang_pred", F.lit("x"))
    for df in (edge, edge.limit(0)):
        for _, stage in pipeline.STAGES:
            df = stage(spark, df, SF)
            df.collect()


def test_rows_with_null_or_shared_ids_are_decided_alone(spark, documents):
    def left(stage, rows):
        return sorted(((r.doc_id, r.text) for r in stage(spark, documents(rows), SF).collect()), key=str)

    copies = [(5, "copy of five"), (None, "copy of five"), (None, "only here"), (None, "only  here"), (7, "one text"), (7, "another text"), (3, "one text")]
    assert left(pipeline.exact, copies) in [sorted([(5, "copy of five"), (None, t), (7, "another text"), (3, "one text")], key=str) for t in ("only here", "only  here")]
    base = [f"w{i}" for i in range(60)]
    like = " ".join(base[:-1] + ["x"])
    base = " ".join(base)
    rows = [(5, base), (None, like), (None, "clean words of another text here"), (None, "second clean row of words"), (7, "third " + like[:20]), (7, like + " y")]
    assert left(pipeline.near, rows) == sorted([rows[0], *rows[2:5]], key=str)
    rows = [(None, f"a{k} " * (10 + k), "en", "ab"[k % 2]) for k in range(40)] + [(4, f"b{k} " * (50 + k), "en", "ab"[k % 2]) for k in range(40)]
    total = sum(len(words(r[1])) for r in rows)
    got = left(pipeline.mixed, rows)
    assert 0.8 * total < sum(len(words(t)) for _, t in got) <= total
    assert len({t for _, t in got}) < len(rows)  # some rows of an id are not taken, though others are
