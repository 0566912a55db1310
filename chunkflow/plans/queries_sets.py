"""Queries on version sets, jobs and arriving events; the experiments; streaming forms."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators.allocation import POLICIES, allocate
from ..operators.baselines import fixed_size_fingerprints
from ..operators.metrics import model_share
from ..sources.bins import generation_digests
from ..sources.streams import SETS, generation_segments, load
from ..spec import PUBLISHED, SCALED, SMALL
from ..streaming import ingest as I
from ..streaming.chunker import chunk_stream
from . import experiments as E
from . import sql as Q

QUERIES: dict = {}
ORACLES: dict = {}


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return add


def _profile(name: str):
    def profile(spark: SparkSession, sf_dir: str) -> DataFrame:
        return generation_digests(spark, sf_dir, name)

    profile.__name__ = f"generations_{name}"
    profile.__doc__ = f"Size and digest of every generation of {name}."
    return query(f"WITH {Q.version_rows(name)}\nSELECT version, strlen(body) AS n_bytes, sha1(body) AS digest FROM g")(profile)


for _name in SETS:
    _profile(_name)

_PIECE = 1 << 16


def _segments(name: str):
    def segments(spark: SparkSession, sf_dir: str) -> DataFrame:
        g = generation_segments(spark, sf_dir, name, _PIECE)
        return g.select("version", "seg_no", F.octet_length("body").cast("long").alias("n_bytes"), F.sha1("body").alias("digest"))

    segments.__name__ = f"generation_segments_{name}"
    segments.__doc__ = f"Size and digest of every segment of every generation of {name}; no row holds a generation."
    piece = f"b[i * {_PIECE} + 1 : least(i * {_PIECE} + {_PIECE}, n)]"
    return query(f"WITH {Q.generation_streams(name)}\nSELECT version, i::INT AS seg_no, least({_PIECE}, n - i * {_PIECE})::BIGINT AS n_bytes, sha1({piece}) AS digest FROM d, unnest(range(0, (n + {_PIECE - 1}) // {_PIECE})) AS r(i)")(segments)


for _name in SETS:
    _segments(_name)

_BLOCK = 1024
_VERSION_CHUNKS = f"""{Q.version_rows("pages")},
b AS (SELECT version, encode(body) AS b, strlen(body) AS n FROM g),
vc AS (SELECT version, i AS chunk_no, sha1(b[i * {_BLOCK} + 1 : least(i * {_BLOCK} + {_BLOCK}, n)]) AS fp, least({_BLOCK}, n - i * {_BLOCK}) AS len FROM b, unnest(range(0, (n + {_BLOCK - 1}) // {_BLOCK})) AS r(i)),
firsts AS (SELECT fp, min(version) AS version, max(len) AS len FROM vc GROUP BY fp),
new AS (SELECT version, count(*) AS new_chunks, sum(len)::BIGINT AS new_bytes FROM firsts GROUP BY version)"""


def _version_chunks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fixed-size chunks of the pages' generations, cut in segments that are multiples of a chunk."""
    g = generation_segments(spark, sf_dir, "pages", 256 * _BLOCK)
    return fixed_size_fingerprints(g.select("version", "seg_no", F.col("body").alias("payload"), F.octet_length("body").cast("long").alias("n_bytes")), _BLOCK)


def _new(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What each generation adds to the store: a chunk counts where it occurs first."""
    c = _version_chunks(spark, sf_dir)
    return c.groupBy("fp").agg(F.min("version").alias("version"), F.max("len").alias("len")).groupBy("version").agg(F.count("*").alias("new_chunks"), F.sum("len").alias("new_bytes"))


@query(f"WITH {_VERSION_CHUNKS}\nSELECT version, new_chunks, new_bytes FROM new")
def new_bytes_by_generation(spark, sf_dir):
    return _new(spark, sf_dir)


@query(f"WITH {_VERSION_CHUNKS}\nSELECT version, new_bytes, round(avg(new_bytes) OVER (ORDER BY version ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 4) AS moving_avg, sum(new_bytes) OVER (ORDER BY version)::BIGINT AS stored FROM new")
def growth_moving_avg(spark, sf_dir):
    w = Window.partitionBy(F.lit(1)).orderBy("version")
    return _new(spark, sf_dir).select("version", "new_bytes", F.round(F.avg("new_bytes").over(w.rowsBetween(-2, 0)), 4).alias("moving_avg"), F.sum("new_bytes").over(w).alias("stored"))


@query(f"WITH {_VERSION_CHUNKS}\nSELECT count(*) AS common FROM (SELECT fp FROM vc WHERE version = 0 INTERSECT SELECT fp FROM vc WHERE version = 1)")
def generation_intersection(spark, sf_dir):
    c = _version_chunks(spark, sf_dir).where("version < 2")
    return c.where("version = 0").select("fp").intersect(c.where("version = 1").select("fp")).agg(F.count("*").alias("common"))


for _f in (E.ratio_loss, E.segment_sweep, E.min_sweep, E.avg_sweep, E.max_sweep, E.dataset_profile, E.ratio_loss_published, E.segment_sweep_published, E.size_sweeps_published):
    query()(_f)

# the experiments on a version set that SQL can follow: the same functions, small sizes, a whole table
SMALL_SETS = ("customer",)
SMALL_LOSS = {
    "small_segment_sweep": [(f"{k}K", SMALL, k << 10) for k in (1, 2, 4, 8)], "small_min_sweep": [(f"min{m}", SMALL.with_(min=m), 4096) for m in (32, 128)],
    "small_avg_sweep": [(f"avg{m}", SMALL.with_(avg=m), 4096) for m in (128, 512)], "small_max_sweep": [(f"max{m}", SMALL.with_(max=m), 4096) for m in (512, 2048)],
}


def _small(name: str, configs: list):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return E.loss_of(E.swept_ratios(spark, sf_dir, SMALL_SETS, configs))

    run.__name__ = name
    run.__doc__ = f"Ratio loss of the segment-parallel baseline on the customers' generations: {', '.join(c[0] for c in configs)}."
    return query(Q.sweep_loss("customer", configs))(run)


for _name, _configs in SMALL_LOSS.items():
    _small(_name, _configs)

_SEGMENTS = SMALL_LOSS["small_segment_sweep"]


@query(Q.sweep_loss("customer", _SEGMENTS, "SELECT dataset, " + ", ".join(f"max(CASE WHEN config = '{c}' THEN reduction_pct END) AS \"{c}\"" for c, _, _ in _SEGMENTS) + " FROM loss GROUP BY dataset"))
def small_reduction_by_segment(spark, sf_dir):
    return E.loss_of(E.swept_ratios(spark, sf_dir, SMALL_SETS, _SEGMENTS)).groupBy("dataset").pivot("config", [c for c, _, _ in _SEGMENTS]).agg(F.first("reduction_pct"))


@query(
    f"""WITH {Q.sweep_chunks("customer", [("S", SMALL, 4096)])}
SELECT dataset, count(DISTINCT version) AS files, (SELECT sum(len)::BIGINT FROM c WHERE method = 'two_stage') AS bytes, count(*) AS chunks, count(DISTINCT fp) AS unique_chunks,
round((SELECT sum(len)::DOUBLE FROM c WHERE method = 'two_stage') / (SELECT sum(l) FROM (SELECT max(len) AS l FROM c WHERE method = 'two_stage' GROUP BY fp)), 6) AS ratio, 1::INT AS rank
FROM c WHERE method = 'two_stage' GROUP BY dataset"""
)
def small_profile(spark, sf_dir):
    return E.profile(spark, sf_dir, SMALL_SETS, ("S", SMALL, 4096))


_SMALL_MINS = {f"min{m}": m for m in (32, 64, 128)}


@query(
    f"""WITH {Q.sweep_chunks("customer", [(c, SMALL.with_(min=m), 4096) for c, m in _SMALL_MINS.items()])},
h AS (SELECT replace(config, 'min', '')::BIGINT AS min_size, start, len FROM c WHERE method = 'two_stage')
SELECT min_size, round(sum(CASE WHEN start + len >= greatest(start + min_size, {SMALL.window}) THEN start + len - greatest(start + min_size, {SMALL.window}) + {SMALL.window} ELSE 0 END) / sum(len), 6) AS hashed_share FROM h GROUP BY min_size"""
)
def small_hashed_share(spark, sf_dir):
    """Share of the customers' bytes that the sequential chunker hashes, by minimum size."""
    fps = E.sweep(spark, sf_dir, SMALL_SETS, [(c, SMALL.with_(min=m), 4096) for c, m in _SMALL_MINS.items()])
    return E.hashed_share(fps, SMALL.window, _SMALL_MINS)


@query()
def ratio_reduction_by_segment(spark, sf_dir):
    """The segment sweep as a table of data sets by segment size."""
    return E.segment_sweep(spark, sf_dir).groupBy("dataset").pivot("config", ["16K", "32K", "64K", "128K", "256K", "512K"]).agg(F.first("reduction_pct"))


_MODELS = (("published", PUBLISHED), ("published_min8k", PUBLISHED.with_(min=8192)), ("scaled", SCALED))


@query(
    "WITH s AS (SELECT * FROM (VALUES "
    + ", ".join(f"('{n}', {s.min}::BIGINT, {s.avg}::BIGINT, {s.max}::BIGINT, {s.window})" for n, s in _MODELS)
    + ") t(spec, min_size, avg_size, max_size, w)), m AS (SELECT *, min_size + avg_size * (1 - exp(-(max_size - min_size)::DOUBLE / avg_size)) AS mean FROM s),\n"
    "b AS (SELECT source, sum(strlen(coalesce(text, '')))::BIGINT AS n_bytes FROM documents GROUP BY source)\n"
    "SELECT source, spec, min_size, avg_size, max_size, n_bytes, round((mean - min_size + w) / mean, 6) AS hashed_share, round(n_bytes * ((mean - min_size + w) / mean), 2) AS hashed_bytes FROM m, b"
)
def hash_cost_model(spark, sf_dir):
    """Share of bytes, and bytes of each source's documents as one stream, that the sequential chunker hashes by the closed form, written with SQL functions."""
    specs = spark.createDataFrame([(n, s.min, s.avg, s.max, s.window) for n, s in _MODELS], "spec string, min_size long, avg_size long, max_size long, w long")
    m = F.expr("min_size + avg_size * (1 - exp(-(max_size - min_size) / avg_size))")
    share = (F.col("m") - F.col("min_size") + F.col("w")) / F.col("m")
    sources = load(spark, sf_dir, "documents").groupBy("source").agg(F.sum(F.coalesce(F.octet_length("text"), F.lit(0)).cast("long")).alias("n_bytes"))
    every = sources.crossJoin(F.broadcast(specs)).withColumn("m", m)
    return every.select("source", "spec", "min_size", "avg_size", "max_size", "n_bytes", F.round(share, 6).alias("hashed_share"), F.round(F.col("n_bytes") * share, 2).alias("hashed_bytes"))


@query()
def hashed_share_by_min(spark, sf_dir):
    """Share of bytes that the sequential chunker hashes on a version set as the minimum grows, beside the model's; falls with the minimum."""
    specs = {f"min{m}": PUBLISHED.with_(min=m) for m in (256, 512, 1024, 2048, 4096, 8192)}
    fps = E.sweep(spark, sf_dir, ("lineitem",), [(c, s, 1 << 20) for c, s in specs.items()])
    model = F.element_at(F.create_map(*(x for s in specs.values() for x in (F.lit(s.min), F.lit(round(model_share(s), 6))))), F.col("min_size").cast("int"))
    return E.hashed_share(fps, PUBLISHED.window, {c: s.min for c, s in specs.items()}).withColumn("model_share", model)


def _jobs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "events").groupBy(F.col("user_id").alias("job")).agg(F.count("*").alias("weight"))


@query(
    """WITH j AS (SELECT user_id AS job, count(*) AS weight FROM events GROUP BY user_id),
p AS (SELECT 'even' AS policy, job, weight, 1 AS w FROM j UNION ALL SELECT 'priority', job, weight, weight FROM j),
q AS (SELECT *, (w * 64) // sum(w) OVER (PARTITION BY policy) AS whole, round(w * 64 / sum(w) OVER (PARTITION BY policy) - (w * 64) // sum(w) OVER (PARTITION BY policy), 9) AS rest FROM p),
r AS (SELECT *, 64 - sum(whole) OVER (PARTITION BY policy) AS spare, row_number() OVER (PARTITION BY policy ORDER BY rest DESC, weight DESC, job) AS k FROM q)
SELECT policy, job, weight, (whole + CASE WHEN k <= spare THEN 1 ELSE 0 END)::BIGINT AS cores FROM r
UNION ALL SELECT 'single', job, weight, CASE WHEN row_number() OVER (ORDER BY weight DESC, job) <= 64 THEN 1 ELSE 0 END FROM j"""
)
def core_allocation(spark, sf_dir):
    """64 cores among the users as jobs, their event counts as priorities, under each policy."""
    out = None
    for p in POLICIES:
        one = allocate(_jobs(spark, sf_dir), 64, p).select(F.lit(p).alias("policy"), "job", "weight", "cores")
        out = one if out is None else out.unionByName(one)
    return out


def _bytes():
    return F.octet_length("props").cast("long")



@query("SELECT time_bucket(INTERVAL 1 DAY, ts) AS start, time_bucket(INTERVAL 1 DAY, ts) + INTERVAL 1 DAY AS \"end\", count(*) AS pieces, sum(strlen(props))::BIGINT AS bytes FROM events GROUP BY 1, 2")
def ingest_tumbling(spark, sf_dir):
    return I.tumbling(load(spark, sf_dir, "events"), "ts", "1 day", _bytes())


@query(
    "SELECT s AS start, s + INTERVAL 2 DAY AS \"end\", count(*) AS pieces, sum(strlen(props))::BIGINT AS bytes FROM (SELECT ts, props, unnest([date_trunc('day', ts)::TIMESTAMP, date_trunc('day', ts)::TIMESTAMP - INTERVAL 1 DAY]) AS s FROM events) GROUP BY 1, 2"
)
def ingest_sliding(spark, sf_dir):
    return I.sliding(load(spark, sf_dir, "events"), "ts", "2 days", "1 day", _bytes())


@query(
    """WITH a AS (SELECT user_id, ts, props, coalesce(ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) > INTERVAL 30 MINUTE, true) AS opens FROM events),
b AS (SELECT *, sum(opens::INT) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM a)
SELECT min(ts) AS start, max(ts) + INTERVAL 30 MINUTE AS "end", user_id, count(*) AS pieces, sum(strlen(props))::BIGINT AS bytes FROM b GROUP BY user_id, s"""
)
def ingest_session(spark, sf_dir):
    return I.session(load(spark, sf_dir, "events"), "ts", "30 minutes", "user_id", _bytes())


def pieces(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Conversations as streams of turns."""
    c = load(spark, sf_dir, "conversations")
    w = Window.partitionBy("conv_id").orderBy("turn", "role", "text")
    numbered = c.withColumn("seq", (F.row_number().over(w) - 1).cast("long")).withColumn("last", F.lead(F.lit(1)).over(w).isNull())
    return numbered.select(F.coalesce(F.col("conv_id").cast("string"), F.lit("")).alias("stream_id"), "seq", F.encode(F.coalesce("text", F.lit("")), "UTF-8").alias("piece"), "last")


_TURNS = "d AS (SELECT coalesce(conv_id::VARCHAR, '') AS stream_id, encode(string_agg(coalesce(text, ''), '' ORDER BY turn NULLS FIRST, role NULLS FIRST, text NULLS FIRST)) AS b, strlen(string_agg(coalesce(text, ''), ''))::BIGINT AS n FROM conversations GROUP BY conv_id)"


@query(f"WITH RECURSIVE {Q.cuts(SMALL, source=_TURNS)},\nr AS ({Q.CHUNK_ROWS})\nSELECT r.*, sha1(b[start + 1 : \"end\"]) AS fp FROM r JOIN d USING (stream_id)")
def stream_chunks(spark, sf_dir):
    """The stateful chunker on all pieces at once; the tests run it in micro-batches against the whole streams."""
    return chunk_stream(pieces(spark, sf_dir), SMALL)
