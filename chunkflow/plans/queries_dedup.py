"""Queries around deduplication: index, ratio, recipes, restore, joins, aggregates, windows and sets over fingerprinted chunks of fixed size."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators import dedup as D
from ..operators import metrics as M
from ..operators.baselines import fingerprinted, fixed_size_fingerprints, whole_stream
from ..operators.joins import salted_join
from ..operators.payload import fixed_with_bytes, with_bytes
from ..sources.streams import document_streams, encoded, load
from ..spec import SMALL, ChunkSpec
from . import sql as Q
from .queries_chunks import exact

QUERIES: dict = {}
ORACLES: dict = {}


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return add


def chunks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """stream_id, lang, source, chunk_no, start, end, len, fp."""
    return fixed_size_fingerprints(document_streams(spark, sf_dir), Q.FIXED)


@query(Q.fixed('SELECT stream_id, chunk_no, start, stop AS "end", len, fp FROM c'))
def chunk_fingerprints(spark, sf_dir):
    return chunks(spark, sf_dir).select("stream_id", "chunk_no", "start", "end", "len", "fp")


@query(Q.fixed("SELECT stream_id, sum(len)::BIGINT AS bytes, count(*) AS chunks FROM c GROUP BY stream_id"))
def payload_lengths(spark, sf_dir):
    """Bytes of chunks, sliced where the payload is."""
    s = document_streams(spark, sf_dir).select("stream_id", "n_bytes", "payload")
    return fixed_with_bytes(s, Q.FIXED).groupBy("stream_id").agg(F.sum(F.octet_length("data")).cast("long").alias("bytes"), F.count("*").alias("chunks"))


_RATIO = "count(*) AS unique_chunks, sum(refs)::BIGINT AS chunks, sum(len * refs)::BIGINT AS bytes, sum(len)::BIGINT AS stored_bytes, round(sum(len * refs)::DOUBLE / sum(len), 6) AS ratio"


@query(Q.fixed(f"SELECT source, {_RATIO} FROM (SELECT source, fp, max(len) AS len, count(*) AS refs FROM c GROUP BY ALL) GROUP BY source"))
def dedup_ratio_by_source(spark, sf_dir):
    return D.dedup_ratio(chunks(spark, sf_dir), ["source"])


@query(Q.fixed(f"SELECT {_RATIO} FROM (SELECT fp, max(len) AS len, count(*) AS refs FROM c GROUP BY ALL)"))
def dedup_ratio_total(spark, sf_dir):
    return D.dedup_ratio(chunks(spark, sf_dir))


@query(f"WITH RECURSIVE {Q.cuts(SMALL)},\nf AS (SELECT lang, sha1(b[start + 1 : stop]) AS fp, len FROM k JOIN d USING (stream_id))\nSELECT lang, {_RATIO} FROM (SELECT lang, fp, max(len) AS len, count(*) AS refs FROM f GROUP BY ALL) GROUP BY lang")
def content_defined_ratio_by_lang(spark, sf_dir):
    return D.dedup_ratio(fingerprinted(document_streams(spark, sf_dir), SMALL), ["lang"])


@query(Q.streams(f"SELECT {_RATIO} FROM (SELECT sha1(b) AS fp, max(n) AS len, count(*) AS refs FROM d WHERE n > 0 GROUP BY ALL)"))
def whole_stream_ratio(spark, sf_dir):
    s = document_streams(spark, sf_dir)
    return D.dedup_ratio(whole_stream(s.select("stream_id", "n_bytes")).join(s.select("stream_id", F.sha1("payload").alias("fp")), "stream_id"))


@query(Q.fixed("SELECT fp, max(len) AS len, arg_min(stream_id, (stream_id, start)) AS first_stream, min_by(start, (stream_id, start)) AS first_start, count(*) AS refs FROM c GROUP BY fp"))
def first_owner(spark, sf_dir):
    return D.build_index(chunks(spark, sf_dir))


@query(Q.fixed("SELECT count(DISTINCT fp) AS unique_chunks, count(*) AS chunks FROM c"))
def distinct_chunks(spark, sf_dir):
    return chunks(spark, sf_dir).agg(F.count_distinct("fp").alias("unique_chunks"), F.count("*").alias("chunks"))


@query(Q.fixed("SELECT fp, count(*) AS refs, max(len) AS len FROM c GROUP BY fp HAVING count(*) > 1"))
def shared_chunks(spark, sf_dir):
    return chunks(spark, sf_dir).groupBy("fp").agg(F.count("*").alias("refs"), F.max("len").alias("len")).where("refs > 1")


@query(Q.fixed("SELECT fp, count(*) AS refs, max(len) AS len FROM c GROUP BY fp ORDER BY refs DESC, fp LIMIT 20"))
def top_shared_chunks(spark, sf_dir):
    return chunks(spark, sf_dir).groupBy("fp").agg(F.count("*").alias("refs"), F.max("len").alias("len")).orderBy(F.desc("refs"), "fp").limit(20)


@query(Q.fixed("SELECT stream_id, chunk_no, row_number() OVER (PARTITION BY fp ORDER BY stream_id, start) = 1 AS stored FROM c"))
def stored_vs_reference(spark, sf_dir):
    return D.stored_or_reference(chunks(spark, sf_dir)).select("stream_id", "chunk_no", "stored")


@query(Q.fixed("SELECT a.source AS a, b.source AS b, sum(a.len)::BIGINT AS shared_bytes, count(*) AS shared_chunks FROM (SELECT source, fp, max(len) AS len FROM c GROUP BY ALL) a JOIN (SELECT DISTINCT source, fp FROM c) b ON a.fp = b.fp AND a.source < b.source GROUP BY ALL"))
def share_matrix(spark, sf_dir):
    return D.share_matrix(chunks(spark, sf_dir), "source")


_FIRST = "source IS NOT DISTINCT FROM (SELECT min(source) FROM documents)"
_LATER = "source IS DISTINCT FROM (SELECT min(source) FROM documents)"


def _generations(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """(chunks of the first source by code point, chunks of all other rows, null source included)."""
    first = load(spark, sf_dir, "documents").agg(F.min("source").alias("first_"))
    c = chunks(spark, sf_dir).join(F.broadcast(first))
    old = F.col("source").eqNullSafe(F.col("first_"))
    return c.where(old).drop("first_"), c.where(~old).drop("first_")


@query(Q.fixed(f"SELECT count(*) AS chunks, sum(len)::BIGINT AS bytes FROM c WHERE {_LATER} AND fp IN (SELECT fp FROM c WHERE {_FIRST})"))
def known_chunks(spark, sf_dir):
    """Chunks of all other rows that the first source's index already holds (left semi join)."""
    old, new = _generations(spark, sf_dir)
    return new.join(old.select("fp"), "fp", "left_semi").agg(F.count("*").alias("chunks"), F.sum("len").alias("bytes"))


@query(Q.fixed(f"SELECT count(*) AS new_chunks, sum(len)::BIGINT AS new_bytes FROM (SELECT fp, max(len) AS len FROM c WHERE {_LATER} AND fp NOT IN (SELECT fp FROM c WHERE {_FIRST}) GROUP BY fp)"))
def ingested_chunks(spark, sf_dir):
    """The rest of the table ingested into the index of its first source: what has to be stored."""
    old, new = _generations(spark, sf_dir)
    fresh, _, _ = D.ingest(new, D.build_index(old))
    return fresh.agg(F.count("*").alias("new_chunks"), F.sum("len").alias("new_bytes"))


@query(Q.fixed("SELECT count(*) AS chunks, sum(refs)::BIGINT AS refs, sum(len)::BIGINT AS bytes FROM (SELECT fp, max(len) AS len, count(*) AS refs FROM c GROUP BY fp)"))
def index_after_ingest(spark, sf_dir):
    old, new = _generations(spark, sf_dir)
    _, index, _ = D.ingest(new, D.build_index(old))
    return index.agg(F.count("*").alias("chunks"), F.sum("refs").alias("refs"), F.sum("len").alias("bytes"))


@query(Q.fixed("SELECT count(*) AS chunks, sum(len)::BIGINT AS bytes FROM (SELECT fp, max(len) AS len FROM c WHERE fp NOT IN (SELECT fp FROM c WHERE lang <> 'de') GROUP BY fp)"))
def garbage_bytes(spark, sf_dir):
    """Index rows that are left over when one language's streams expire."""
    c = chunks(spark, sf_dir)
    return D.garbage(D.build_index(c), c.where("lang <> 'de'")).agg(F.count("*").alias("chunks"), F.sum("len").alias("bytes"))


@query(Q.streams("SELECT stream_id, sha1(b) AS digest FROM d WHERE n > 0"))
def restore_check(spark, sf_dir):
    """Streams rebuilt from recipe and store; their digests are those of the originals."""
    s = document_streams(spark, sf_dir).select("stream_id", "n_bytes", "payload")
    data = with_bytes(s, SMALL).withColumn("fp", F.sha1("data"))
    return D.restore(D.recipes(data), D.store(data)).select("stream_id", F.sha1("payload").alias("digest"))


@query(Q.fixed("SELECT count(*) AS chunks, sum(c.len)::BIGINT AS bytes, sum(refs)::BIGINT AS refs FROM c JOIN (SELECT fp, count(*) AS refs FROM c GROUP BY fp) i USING (fp)"))
def salted_recipe_join(spark, sf_dir):
    """Recipes with their index rows, joined on salted fingerprints: a chunk that a third of all rows hold is met by many tasks."""
    c = chunks(spark, sf_dir)
    met = salted_join(c.select("fp", "stream_id", "chunk_no", "len"), c.groupBy("fp").agg(F.count("*").alias("refs")), "fp")
    return met.agg(F.count("*").alias("chunks"), F.sum("len").alias("bytes"), F.sum("refs").alias("refs"))


@query()
def approx_distinct_chunks(spark, sf_dir):
    """Distinct chunks by a sketch of fixed size (relative deviation 2 %); the tests hold it against the exact count."""
    return chunks(spark, sf_dir).agg(F.approx_count_distinct("fp", 0.02).alias("unique_chunks"), F.count("*").alias("chunks"))


_FINE = ChunkSpec(16, 64, 256, window=16)
_ITEMS = "d AS (SELECT item_id::VARCHAR AS stream_id, encode(coalesce(text, '')) AS b, strlen(coalesce(text, ''))::BIGINT AS n FROM benchmark)"


@query(
    f"""WITH x AS (SELECT * FROM (WITH RECURSIVE {Q.cuts(_FINE)} SELECT DISTINCT sha1(b[start + 1 : stop]) AS fp FROM k JOIN d USING (stream_id))),
i AS (SELECT * FROM (WITH RECURSIVE {Q.cuts(_FINE, source=_ITEMS)} SELECT stream_id, sha1(b[start + 1 : stop]) AS fp, len FROM k JOIN d USING (stream_id)))
SELECT stream_id AS item_id, sum(len)::BIGINT AS bytes, coalesce(sum(len) FILTER (WHERE fp IN (SELECT fp FROM x)), 0)::BIGINT AS found_bytes FROM i GROUP BY stream_id"""
)
def benchmark_contamination(spark, sf_dir):
    """Bytes of each benchmark item whose content-defined chunks occur in some document: cuts follow the content, so a quoted passage gives the same chunks past its first cut."""
    items = encoded(load(spark, sf_dir, "benchmark").select(F.col("item_id").cast("string").alias("stream_id"), "text"), "text").drop("text")
    docs = fingerprinted(document_streams(spark, sf_dir).select("stream_id", "n_bytes", "payload"), _FINE).select("fp").distinct()
    own = fingerprinted(items, _FINE).join(docs.withColumn("there", F.lit(True)), "fp", "left")
    return own.groupBy(F.col("stream_id").alias("item_id")).agg(F.sum("len").alias("bytes"), F.coalesce(F.sum(F.when(F.col("there"), F.col("len"))), F.lit(0)).cast("long").alias("found_bytes"))


@query(Q.fixed('SELECT stream_id, chunk_no, fp FROM c ORDER BY stream_id, chunk_no LIMIT 50 OFFSET 100'))
def recipe_page(spark, sf_dir):
    return D.recipes(chunks(spark, sf_dir)).orderBy("stream_id", "chunk_no").offset(100).limit(50)


@query(Q.fixed("SELECT source, count(*) AS chunks, sum(len)::BIGINT AS bytes, min(len) AS min_len, max(len) AS max_len, round(avg(len), 4) AS avg_len FROM c GROUP BY source"))
def chunk_size_stats(spark, sf_dir):
    return M.chunk_stats(chunks(spark, sf_dir), ["source"])


@query(Q.two_stage("SELECT quantile_disc(len, 0.1) AS p10, quantile_disc(len, 0.5) AS p50, quantile_disc(len, 0.9) AS p90 FROM k"))
def chunk_length_quantiles(spark, sf_dir):
    return exact(spark, sf_dir).agg(*(F.expr(f"percentile_disc({p}) within group (order by len)").cast("long").alias(f"p{round(100 * p)}") for p in (0.1, 0.5, 0.9)))


@query(Q.two_stage("SELECT floor(log2(len))::BIGINT AS bin, count(*) AS chunks, sum(len)::BIGINT AS bytes FROM k GROUP BY 1"))
def chunk_size_histogram(spark, sf_dir):
    return exact(spark, sf_dir).groupBy(F.floor(F.log2("len")).cast("long").alias("bin")).agg(F.count("*").alias("chunks"), F.sum("len").alias("bytes"))


@query(Q.two_stage("SELECT stream_id, start, len, ntile(10) OVER w AS decile, round(percent_rank() OVER w, 6) AS rank_share, round(cume_dist() OVER w, 6) AS cum_share FROM k WINDOW w AS (PARTITION BY cut_kind ORDER BY len, stream_id, start)"))
def length_deciles(spark, sf_dir):
    """Ranks from two levels: bins of (length, head of the stream's id), which ascend with the order, and places inside a bin; no task sorts all chunks of a kind."""
    c = exact(spark, sf_dir).select("stream_id", "start", "len", "cut_kind", F.substring("stream_id", 1, 3).alias("head"))
    bin_ = ["cut_kind", "len", "head"]
    sizes = c.groupBy(*bin_).agg(F.count("*").alias("m"))
    before = Window.partitionBy("cut_kind").orderBy("len", "head").rowsBetween(Window.unboundedPreceding, -1)
    sizes = sizes.withColumn("before", F.coalesce(F.sum("m").over(before), F.lit(0))).withColumn("n", F.sum("m").over(Window.partitionBy("cut_kind"))).drop("m")
    placed = c.withColumn("inner", F.row_number().over(Window.partitionBy(*bin_).orderBy("stream_id", "start"))).join(sizes, bin_).withColumn("r", F.col("before") + F.col("inner"))
    decile = F.expr("if(r <= (n % 10) * (n div 10 + 1), (r - 1) div (n div 10 + 1), n % 10 + (r - 1 - (n % 10) * (n div 10 + 1)) div greatest(n div 10, 1)) + 1")
    shares = [F.round(F.expr("if(n = 1, 0D, (r - 1) / (n - 1))"), 6).alias("rank_share"), F.round(F.expr("r / n"), 6).alias("cum_share")]
    return placed.select("stream_id", "start", "len", decile.cast("long").alias("decile"), *shares)


@query(Q.fixed("SELECT lang, source, sum(len)::BIGINT AS bytes, count(*) AS chunks FROM c GROUP BY ROLLUP (lang, source)"))
def rollup_bytes(spark, sf_dir):
    return chunks(spark, sf_dir).rollup("lang", "source").agg(F.sum("len").alias("bytes"), F.count("*").alias("chunks"))


@query(Q.fixed("SELECT lang, source, sum(len)::BIGINT AS bytes FROM c GROUP BY CUBE (lang, source)"))
def cube_lang_source(spark, sf_dir):
    return chunks(spark, sf_dir).cube("lang", "source").agg(F.sum("len").alias("bytes"))


@query(Q.fixed("SELECT lang, source, sum(len)::BIGINT AS bytes FROM c GROUP BY GROUPING SETS ((lang), (source), ())"))
def grouping_sets_bytes(spark, sf_dir):
    chunks(spark, sf_dir).createOrReplaceTempView("chunkflow_fixed")
    return spark.sql("SELECT lang, source, sum(len) AS bytes FROM chunkflow_fixed GROUP BY GROUPING SETS ((lang), (source), ())")


@query(Q.fixed("SELECT source, stream_id, n_chunks FROM (SELECT *, row_number() OVER (PARTITION BY source ORDER BY n_chunks DESC, stream_id) AS r FROM (SELECT source, stream_id, count(*) AS n_chunks FROM c GROUP BY ALL)) WHERE r <= 3"))
def largest_streams_per_source(spark, sf_dir):
    per = chunks(spark, sf_dir).groupBy("source", "stream_id").agg(F.count("*").alias("n_chunks"))
    w = Window.partitionBy("source").orderBy(F.desc("n_chunks"), "stream_id")
    return per.withColumn("r", F.row_number().over(w)).where("r <= 3").drop("r")


@query(Q.fixed("SELECT count(*) AS common FROM (SELECT fp FROM c WHERE lang = 'en' INTERSECT SELECT fp FROM c WHERE lang <> 'en')"))
def language_intersection(spark, sf_dir):
    c = chunks(spark, sf_dir)
    return c.where("lang = 'en'").select("fp").intersect(c.where("lang <> 'en'").select("fp")).agg(F.count("*").alias("common"))


@query(Q.fixed("SELECT count(*) AS only_here FROM (SELECT fp FROM c WHERE lang = 'en' EXCEPT SELECT fp FROM c WHERE lang <> 'en')"))
def language_difference(spark, sf_dir):
    c = chunks(spark, sf_dir)
    return c.where("lang = 'en'").select("fp").subtract(c.where("lang <> 'en'").select("fp")).agg(F.count("*").alias("only_here"))


@query(Q.fixed("SELECT quality, count(*) AS chunks, count(DISTINCT fp) AS unique_chunks, sum(len)::BIGINT AS bytes FROM c JOIN labels ON labels.doc_id::VARCHAR = c.stream_id GROUP BY quality"))
def chunks_by_label(spark, sf_dir):
    lab = load(spark, sf_dir, "labels").select(F.col("doc_id").cast("string").alias("stream_id"), "quality")
    return chunks(spark, sf_dir).join(lab, "stream_id").groupBy("quality").agg(F.count("*").alias("chunks"), F.count_distinct("fp").alias("unique_chunks"), F.sum("len").alias("bytes"))


@query("SELECT r_name, count(*) AS customers, sum(strlen(c_name))::BIGINT AS bytes FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name")
def bytes_by_region(spark, sf_dir):
    """Small fixed tables on the other side of a join; Spark broadcasts them by their measured size."""
    c, n, r = (load(spark, sf_dir, t) for t in ("customer", "nation", "region"))
    return c.join(n, c.c_nationkey == n.n_nationkey).join(r, n.n_regionkey == r.r_regionkey).groupBy("r_name").agg(F.count("*").alias("customers"), F.sum(F.octet_length("c_name")).cast("long").alias("bytes"))


@query("SELECT conv_id, turn, coalesce(sum(strlen(coalesce(text, ''))) OVER (PARTITION BY conv_id ORDER BY turn ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS offset_bytes FROM conversations")
def piece_offsets(spark, sf_dir):
    """Where each turn of a conversation starts in the stream of its turns."""
    w = Window.partitionBy("conv_id").orderBy("turn").rowsBetween(Window.unboundedPreceding, -1)
    size = F.octet_length(F.coalesce("text", F.lit(""))).cast("long")
    return load(spark, sf_dir, "conversations").select("conv_id", "turn", F.coalesce(F.sum(size).over(w), F.lit(0)).alias("offset_bytes"))
