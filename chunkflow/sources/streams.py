"""Streams: (dataset, version, stream_id, n_bytes, payload) from the given tables, from files, and as edited generations."""

from __future__ import annotations

from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def encoded(streams: DataFrame, text: Column | str) -> DataFrame:
    """Adds payload (UTF-8 bytes; null counts as empty) and n_bytes; lengths are bytes, never characters."""
    body = F.encode(F.coalesce(F.col(text) if isinstance(text, str) else text, F.lit("")), "UTF-8")
    return streams.withColumn("payload", body).withColumn("n_bytes", F.octet_length("payload").cast("long"))


def document_streams(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One stream per document, with the document's language and source."""
    docs = load(spark, sf_dir, "documents")
    return encoded(docs.select(F.col("doc_id").cast("string").alias("stream_id"), "lang", "source", "text"), "text").drop("text")


def joined(df: DataFrame, group: list[str], key: list[str], text: str = "text") -> DataFrame:
    """Rows of a group joined by line feeds in key order: an archive-like stream."""
    ordered = F.array_sort(F.collect_list(F.struct(*dict.fromkeys([*key, text]))))
    body = F.array_join(F.transform(ordered, lambda x: x[text]), "\n")
    return encoded(df.groupBy(*group).agg(body.alias("body_")), "body_").drop("body_")


@dataclass(frozen=True)
class VersionSet:
    """Edited generations of a table: how many, how many slots rows are dealt to, key and row text in SQL that both engines read alike."""

    table: str
    versions: int
    slots: int
    key: str
    text: str


def _cents(column: str) -> str:
    return f"cast(cast(round({column} * 100) as bigint) as string)"


def _fields(*parts: str) -> str:
    return " || '|' || ".join(parts)


def _s(*columns: str) -> list[str]:
    return [f"cast({c} as string)" for c in columns]


SETS = {
    s.table: s
    for s in (
        VersionSet("documents", 6, 100, "doc_id", "text"),
        VersionSet("pages", 8, 100, "page_id", "html"),
        VersionSet("conversations", 12, 200, "conv_id * 100 + turn", "text"),
        VersionSet("orders", 16, 1500, "o_orderkey", _fields(*_s("o_orderkey", "o_custkey"), "o_orderstatus", _cents("o_totalprice"), "cast(datediff(o_orderdate, date '1970-01-01') as string)", "o_orderpriority")),
        VersionSet("lineitem", 6, 3000, "l_orderkey * 10 + l_linenumber", _fields(*_s("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber"), _cents("l_quantity"), _cents("l_extendedprice"), "l_returnflag", "l_linestatus")),
        VersionSet("customer", 6, 60, "c_custkey", _fields(*_s("c_custkey", "c_name", "c_nationkey"), _cents("c_acctbal"))),
        VersionSet("events", 10, 1500, "event_id", _fields(*_s("event_id", "user_id"), "event_type", _cents("value"), "props")),
    )
}


def edited_rows(rows: DataFrame, versions: int, slots: int) -> DataFrame:
    """(k, t) rows -> (version, k, t, e): e is the row's text in that generation; dropped rows are gone. Edits accumulate."""
    rows = rows.withColumn("s", F.expr(f"pmod(shiftright(k * 2654435761, 7), {slots})"))
    every = rows.withColumn("version", F.explode(F.sequence(F.lit(0), F.lit(versions - 1))))
    hit = (F.col("s") < versions) & (F.col("s") <= F.col("version"))
    kind = F.col("k") % 3
    text = F.when(~hit, F.col("t")).when(kind == 1, F.concat("t", F.lit("#"), F.col("s").cast("string"))).otherwise(F.expr("substring(t, div(length(t), 2) + 1)".replace("div(length(t), 2)", "(length(t) div 2)")))
    return every.where(~(hit & (kind == 0))).select("version", "k", "t", text.alias("e"))


def set_rows(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """(k, t): key and text of the rows of a version set. Rows without a key or a text are in no generation."""
    s = SETS[name]
    return load(spark, sf_dir, s.table).select(F.expr(s.key).cast("long").alias("k"), F.expr(s.text).alias("t")).where("k is not null and t is not null")


def placed_rows(rows: DataFrame, versions: int, slots: int, bin_rows: int = 20_000) -> DataFrame:
    """version, at, n, e: where each row's text (with the line feed that follows it) stands in its generation's stream, in bytes, and the length n of that stream.

    Two levels of sums: bins of a range of keys, then rows inside a bin, so no task sorts a generation. Keys should be spread; equal keys share a bin."""
    lo, hi, count = rows.agg(F.min("k"), F.max("k"), F.count("*")).first()
    width = max(1, ((hi or 0) - (lo or 0) + 1) * bin_rows // max(count, 1))
    e = edited_rows(rows, versions, slots).withColumn("m", F.octet_length("e").cast("long") + 1).withColumn("bin", F.expr(f"k div {width}L"))
    bins = e.groupBy("version", "bin").agg(F.sum("m").alias("bin_bytes"))
    before = Window.partitionBy("version").orderBy("bin").rowsBetween(Window.unboundedPreceding, -1)
    bins = bins.select("version", "bin", F.coalesce(F.sum("bin_bytes").over(before), F.lit(0)).alias("bin_at"), (F.sum("bin_bytes").over(Window.partitionBy("version")) - 1).alias("n_bytes"))
    inside = Window.partitionBy("version", "bin").orderBy("k", "t").rowsBetween(Window.unboundedPreceding, 0)
    placed = e.withColumn("upto", F.sum("m").over(inside)).join(bins, ["version", "bin"])
    return placed.select("version", (F.col("bin_at") + F.col("upto") - F.col("m")).alias("at"), "m", "n_bytes", F.concat("e", F.lit("\n")).alias("e"))


def segment_pieces(placed: DataFrame, segment: int, halo: int) -> DataFrame:
    """version, seg, at, n_bytes, body: each row's bytes for each segment that it, or the segment's halo before it, overlaps."""
    last = F.expr(f"(least(at + m, n_bytes) - 1 + {halo}) div {segment}L")
    at = placed.where("at < n_bytes").withColumn("seg", F.explode(F.sequence(F.expr(f"at div {segment}L"), F.least(last, F.expr(f"(n_bytes - 1) div {segment}L")))))
    return at.select("version", "seg", "at", "n_bytes", F.encode("e", "UTF-8").alias("body"))


def join_pieces(group: pa.Table, segment: int, halo: int) -> tuple[int, int, int, int, int, bytes]:
    """(version, number, start, base, length of the stream, body from ``base`` on) of one segment."""
    version, seg, n = (group.column(c)[0].as_py() for c in ("version", "seg", "n_bytes"))
    start = seg * segment
    base, end = max(0, start - halo), min(start + segment, n)
    ordered = group.sort_by("at")
    offset = ordered.column("at")[0].as_py()
    body = b"".join(ordered.column("body").to_pylist())
    return version, seg, start, base, n, body[base - offset : end - offset]


def generation_segments(spark: SparkSession, sf_dir: str, name: str, segment: int, halo: int = 0) -> DataFrame:
    """dataset, version, stream_id, seg_no, seg_start, base, n_bytes, body: the generations of a table as segments of ``segment`` bytes, each with ``halo`` bytes before it.

    No row holds more than a segment and its halo; the table's bytes are shuffled once, by segment."""
    s = SETS[name]
    pieces = segment_pieces(placed_rows(set_rows(spark, sf_dir, name), s.versions, s.slots), segment, halo)

    def join(group: pa.Table) -> pa.Table:
        values = join_pieces(group, segment, halo)
        kinds = [pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.binary()]
        return pa.Table.from_arrays([pa.array([v], k) for v, k in zip(values, kinds)], ["version", "seg_no", "seg_start", "base", "n_bytes", "body"])

    out = pieces.groupBy("version", "seg").applyInArrow(join, "version int, seg_no int, seg_start long, base long, n_bytes long, body binary")
    return out.select(F.lit(name).alias("dataset"), "version", F.concat(F.lit(f"{name}/"), F.col("version").cast("string")).alias("stream_id"), "seg_no", "seg_start", "base", "n_bytes", "body")


def generations(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """The version set of a table as one row per generation, for tables whose text fits a row; ``generation_segments`` has no such bound."""
    s = SETS[name]
    out = joined(edited_rows(set_rows(spark, sf_dir, name), s.versions, s.slots), ["version"], ["k", "t", "e"], "e")
    return out.select(F.lit(name).alias("dataset"), "version", F.concat(F.lit(f"{name}/"), F.col("version").cast("string")).alias("stream_id"), "n_bytes", "payload")


def read_files(spark: SparkSession, path: str, glob: str | None = None) -> DataFrame:
    """Whole small files as streams (a row is limited to 2 GB; longer files by ``byte_ranges``)."""
    reader = spark.read.format("binaryFile")
    if glob:
        reader = reader.option("pathGlobFilter", glob)
    return reader.load(path).select(F.col("path").alias("stream_id"), F.col("length").alias("n_bytes"), F.col("content").alias("payload"))


def read_text_streams(spark: SparkSession, path: str) -> DataFrame:
    return encoded(spark.read.text(path, wholetext=True).select(F.input_file_name().alias("stream_id"), "value"), "value").drop("value")


def read_records(spark: SparkSession, path: str, kind: str, key: str) -> DataFrame:
    """CSV or JSON records as one stream per key, each record printed as JSON."""
    df = getattr(spark.read.option("header", True), kind)(path)
    return joined(df.select(F.col(key).cast("string").alias("stream_id"), F.to_json(F.struct(*df.columns)).alias("text")), ["stream_id"], ["text"])
