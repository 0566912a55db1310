"""The corpus pipeline: five stages over ``documents``, each written as Parquet and read again as the next one's input.

1. language: documents stay if the model is sure enough of a language (score of ``LEAST_SCORE`` or more). Texts without a letter (or null) score 0; the rest is
   rejected by the network's score alone. Where no language can be learned at all (no labelled row), every text with a letter stays.
2. exact: of equal texts the row with the smallest doc_id stays.
3. near: of each group of near-duplicates (five words, similarity 0.8) the row with the smallest doc_id stays.
4. mix: a document stays as often as the mix takes it (not at all, once, up to three times).
5. tokens: the ids' count and digests of every row that is left.

Stages 1 to 4 return the columns of ``documents``. Every row has a decision of its own: stages 2 to 4 give each row a number, which breaks ties of doc_id (nulls last), and join
decisions back by it, so rows with a null id or a shared id are told apart and of repeated rows one stays. An empty table passes as an empty table. Further columns pass
through, whatever their names. Stage functions take (spark, docs, sf_dir).
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from chunkflow.llm.common import Scratch, free_name, scratch_scope
from chunkflow.llm.op4_langid import learn, predict
from chunkflow.llm.op5_bpe import digests
from chunkflow.llm.op7_exact import exact_dedup
from chunkflow.llm.op8_near import near_duplicates
from chunkflow.llm.op10_mix import mix

#: The softmax of a language that a document needs to stay.
LEAST_SCORE = 0.4


def _numbered(docs: DataFrame, tag: str) -> tuple[DataFrame, str]:
    """Rows of docs with a number of their own, and that column's name.

    That is doc_id where it is never null and never repeats (ids alone are counted). Otherwise the rows are numbered and written once, as a number must not
    change between reads; texts are not shuffled either way."""
    name = free_name("row_", docs.columns)
    if docs.groupBy(F.col("doc_id").alias("id_")).count().where("count > 1 or id_ is null").isEmpty():
        return docs.withColumn(name, F.col("doc_id").cast("long")), name
    return Scratch(docs.sparkSession, tag).keep(docs.withColumn(name, F.monotonically_increasing_id()), "rows"), name


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows whose language the model tells; a row is carried through the model whole. Null texts and texts without a letter go."""
    model = learn(docs)
    if model is None:
        return docs.where(F.coalesce(F.col("text").rlike(r"\p{L}"), F.lit(False)))
    return predict(docs, model, carry=docs.columns).where(F.col("score") >= LEAST_SCORE).select("row.*")


def exact(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each group of equal texts (null counts as empty): that of the smallest doc_id, nulls last, ties by the row's place."""
    rows, name = _numbered(docs, "exact-rows")
    gone = exact_dedup(rows, row_col=name).where("not kept").select(name)
    return rows.join(gone, name, "left_anti").select(*docs.columns)


def near(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each group of near-duplicates, chosen likewise; texts without words (or null) are linked with nothing and stay."""
    rows, name = _numbered(docs, "near-rows")
    gone = near_duplicates(rows, row_col=name).where("not kept").select(name)
    return rows.join(gone, name, "left_anti").select(*docs.columns)


def mixed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each row as often as the mix takes it; rows without words (or null) are never taken. A null source is a source."""
    rows, name = _numbered(docs, "mix-rows")
    times = free_name("times_", rows.columns)
    taken = mix(rows, row_col=name).where("taken > 0").select(name, F.expr("taken div size").cast("int").alias(times))
    copies = rows.join(taken, name).select(*docs.columns, F.explode(F.sequence(F.lit(1), F.col(times))).alias(free_name("copy_", rows.columns)))
    return copies.select(*docs.columns)


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, n_tokens, ids_sha256 and decoded_sha256 of every row; a null text counts as empty."""
    return digests(docs)


STAGES = [("language", language), ("exact", exact), ("near", near), ("mix", mixed), ("tokens", tokens)]

#: Stages 1, 3 and 5 are beyond SQL; the tests hold the pipeline against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``; the last one's rows are returned."""
    scratch = Scratch(spark, "pipeline")
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for k, (name, stage) in enumerate(STAGES[:-1]):
        with scratch_scope():  # a stage's own tables go as soon as its rows are written
            docs = scratch.keep(stage(spark, docs, sf_dir), name)
        if k:
            scratch.drop(STAGES[k - 1][0])
    return STAGES[-1][1](spark, docs, sf_dir)
