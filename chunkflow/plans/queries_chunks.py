"""Queries on the chunkers: stages, methods, baselines, and the measures on their chunks."""

from __future__ import annotations

import warnings

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.register import register
from ..operators import baselines as B
from ..operators import metrics as M
from ..operators.bitmap import candidate_bitmaps, pack_bits, scan_bits
from ..operators.candidates import candidate_density, candidates, candidates_catalyst
from ..operators.segments import segment_plan, segmentize
from ..operators.select import select_cuts
from ..operators.two_stage import chunk, choose, two_stage
from ..sources.streams import document_streams
from ..spec import SMALL, SMALL_SEGMENTS, SegmentSpec
from . import sql as Q

warnings.filterwarnings("ignore", message="min < window")
QUERIES: dict = {}
ORACLES: dict = {}


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return add


def docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return document_streams(spark, sf_dir).select("stream_id", "n_bytes", "payload")


def stage1(spark: SparkSession, sf_dir: str, **kw) -> DataFrame:
    return candidates(segmentize(docs(spark, sf_dir), SMALL_SEGMENTS, SMALL), SMALL, **kw)


def exact(spark: SparkSession, sf_dir: str, **kw) -> DataFrame:
    return two_stage(docs(spark, sf_dir), SMALL, SMALL_SEGMENTS, **kw)


_CAND = f"WITH {Q.candidates(SMALL)}\nSELECT stream_id, pos FROM cand"
_CUTS = Q.two_stage(Q.CHUNK_ROWS)


@query(_CAND)
def stage1_candidates(spark, sf_dir):
    return stage1(spark, sf_dir)


@query(_CAND)
def stage1_candidates_left_halo(spark, sf_dir):
    return candidates(segmentize(docs(spark, sf_dir), SegmentSpec(3000, 2, "left"), SMALL), SMALL)


@query(_CAND)
def stage1_candidates_lanes(spark, sf_dir):
    return stage1(spark, sf_dir, kernel="lanes", lanes=256)


@query(_CAND)
def candidates_direct(spark, sf_dir):
    return candidates_catalyst(docs(spark, sf_dir), SMALL)


@query(_CUTS)
def two_stage_cuts(spark, sf_dir):
    return exact(spark, sf_dir)


@query(_CUTS)
def two_stage_cuts_bit_array(spark, sf_dir):
    return exact(spark, sf_dir, method="bits")


@query(_CUTS)
def two_stage_cuts_native(spark, sf_dir):
    return exact(spark, sf_dir, method="catalyst")


@query(_CUTS)
def two_stage_cuts_by_ranges(spark, sf_dir):
    return exact(spark, sf_dir, method="parallel", range_bytes=2048)


@query(_CUTS)
def many_streams_fused_cuts(spark, sf_dir):
    return chunk(docs(spark, sf_dir), SMALL, "MFMS")


@query(_CUTS)
def planned_cuts(spark, sf_dir):
    return choose(docs(spark, sf_dir), SMALL, SMALL_SEGMENTS, task_bytes=4096)


@query(_CUTS)
def sequential_cuts(spark, sf_dir):
    return B.sequential(docs(spark, sf_dir), SMALL)


@query(_CUTS)
def file_parallel_cuts(spark, sf_dir):
    return chunk(docs(spark, sf_dir), SMALL, "MFSS")


@query(Q.segment_alone(Q.CHUNK_ROWS))
def segment_parallel_cuts(spark, sf_dir):
    return B.segment_parallel(docs(spark, sf_dir), SMALL, SMALL_SEGMENTS)


@query(Q.edge_blind(Q.CHUNK_ROWS))
def regional_loss_cuts(spark, sf_dir):
    return B.regional_loss(docs(spark, sf_dir), SMALL, SMALL_SEGMENTS)


@query(Q.fixed('SELECT stream_id, chunk_no, start, stop AS "end", len, CASE WHEN len = 256 THEN \'max\' ELSE \'eof\' END AS cut_kind FROM c'))
def fixed_size_chunks(spark, sf_dir):
    return B.fixed_size(docs(spark, sf_dir), Q.FIXED)


@query(Q.streams("SELECT stream_id, 0 AS chunk_no, 0::BIGINT AS start, n AS \"end\", n AS len, 'eof' AS cut_kind FROM d WHERE n > 0"))
def whole_stream_chunks(spark, sf_dir):
    return B.whole_stream(docs(spark, sf_dir))


@query(_CUTS)
def lateral_udtf_chunks(spark, sf_dir):
    register(spark)
    docs(spark, sf_dir).createOrReplaceTempView("chunkflow_streams")
    return spark.sql(f"SELECT s.stream_id, c.* FROM chunkflow_streams s, LATERAL cdc_chunks(s.payload, {SMALL.min}, {SMALL.avg}, {SMALL.max}, {SMALL.window}) c")


@query(Q.two_stage("SELECT lang, count(*) AS chunks, sum(len)::BIGINT AS bytes, sum(CASE WHEN cut_kind = 'max' THEN 1 ELSE 0 END)::BIGINT AS forced FROM k JOIN d USING (stream_id) GROUP BY lang"))
def chunks_by_lang(spark, sf_dir):
    s = document_streams(spark, sf_dir)
    cut = two_stage(s.select("stream_id", "n_bytes", "payload"), SMALL, SMALL_SEGMENTS)
    return cut.join(s.select("stream_id", "lang"), "stream_id").groupBy("lang").agg(
        F.count("*").alias("chunks"), F.sum("len").alias("bytes"), F.sum(F.when(F.col("cut_kind") == "max", 1).otherwise(0)).cast("long").alias("forced")
    )


@query(Q.streams("SELECT stream_id, n AS n_bytes FROM d"))
def stream_profile(spark, sf_dir):
    return docs(spark, sf_dir).select("stream_id", "n_bytes")


@query(Q.streams(f"SELECT stream_id, n AS n_bytes, n < {SMALL.window} AS below_window FROM d WHERE n <= {SMALL.min}"))
def short_streams(spark, sf_dir):
    return docs(spark, sf_dir).where(F.col("n_bytes") <= SMALL.min).select("stream_id", "n_bytes", (F.col("n_bytes") < SMALL.window).alias("below_window"))


@query(Q.two_stage(f"SELECT count(*) FILTER (WHERE NOT (len BETWEEN {SMALL.min} AND {SMALL.max} OR (cut_kind = 'eof' AND len <= {SMALL.max}))) AS violations, count(*) AS chunks FROM k"))
def size_rule_violations(spark, sf_dir):
    bad = ~(F.col("len").between(SMALL.min, SMALL.max) | ((F.col("cut_kind") == "eof") & (F.col("len") <= SMALL.max)))
    return exact(spark, sf_dir).agg(F.count(F.when(bad, 1)).alias("violations"), F.count("*").alias("chunks"))


@query(Q.two_stage("SELECT cut_kind, count(*) AS chunks, sum(len)::BIGINT AS bytes FROM k GROUP BY cut_kind"))
def cuts_by_kind(spark, sf_dir):
    return exact(spark, sf_dir).groupBy("cut_kind").agg(F.count("*").alias("chunks"), F.sum("len").alias("bytes"))


@query(Q.two_stage(f"SELECT stream_id, start, len FROM k WHERE cut_kind = 'eof' AND len < {SMALL.min}"))
def tiny_tails(spark, sf_dir):
    return exact(spark, sf_dir).where(f"cut_kind = 'eof' and len < {SMALL.min}").select("stream_id", "start", "len")


@query(f"WITH {Q.candidates(SMALL)}\nSELECT (SELECT count(*) FROM cand) AS candidates, sum(n)::BIGINT AS n_bytes, round((SELECT count(*) FROM cand) / sum(n), 9) AS density, round(1.0::DOUBLE / {SMALL.avg}, 9) AS expected FROM d")
def candidate_densities(spark, sf_dir):
    return candidate_density(stage1(spark, sf_dir), docs(spark, sf_dir), SMALL)


@query(f"WITH {Q.candidates(SMALL)}\nSELECT stream_id, list(pos ORDER BY pos)::VARCHAR AS positions FROM cand GROUP BY stream_id")
def candidate_lists(spark, sf_dir):
    return stage1(spark, sf_dir).groupBy("stream_id").agg(F.concat(F.lit("["), F.array_join(F.array_sort(F.collect_list("pos")), ", "), F.lit("]")).alias("positions"))


@query(f"WITH {Q.candidates(SMALL)}\nSELECT stream_id, (pos - 1) // 32768 + 1 AS bucket, count(*) AS bits FROM cand GROUP BY ALL")
def candidate_bit_counts(spark, sf_dir):
    return candidate_bitmaps(stage1(spark, sf_dir)).select("stream_id", "bucket", F.bitmap_count("bits").alias("bits"))


@query(f"WITH {Q.candidates(SMALL)}\nSELECT stream_id, pos, lead(pos) OVER w - pos AS gap, first_value(pos) OVER w AS first_pos FROM cand WINDOW w AS (PARTITION BY stream_id ORDER BY pos)")
def candidate_gaps(spark, sf_dir):
    w = Window.partitionBy("stream_id").orderBy("pos")
    return stage1(spark, sf_dir).select("stream_id", "pos", (F.lead("pos").over(w) - F.col("pos")).alias("gap"), F.first_value("pos").over(w).alias("first_pos"))


@query(f"WITH {Q.candidates(SMALL)}\nSELECT stream_id, pos, min(pos) OVER (PARTITION BY stream_id ORDER BY pos RANGE BETWEEN {SMALL.min} FOLLOWING AND {SMALL.max} FOLLOWING) AS successor FROM cand")
def successor_candidates(spark, sf_dir):
    w = Window.partitionBy("stream_id").orderBy("pos").rangeBetween(SMALL.min, SMALL.max)
    return stage1(spark, sf_dir).select("stream_id", "pos", F.min("pos").over(w).alias("successor"))


@query(f"WITH {Q.candidates(SMALL)}\nSELECT d.stream_id, n AS n_bytes FROM d ANTI JOIN cand USING (stream_id) WHERE n > 0")
def streams_without_candidates(spark, sf_dir):
    s = docs(spark, sf_dir)
    return s.where("n_bytes > 0").select("stream_id", "n_bytes").join(stage1(spark, sf_dir).select("stream_id").distinct(), "stream_id", "left_anti")


_STEP = SMALL_SEGMENTS.bytes * SMALL_SEGMENTS.batch


@query(
    Q.streams(
        f"SELECT stream_id, n AS n_bytes, (n + {SMALL_SEGMENTS.bytes - 1}) // {SMALL_SEGMENTS.bytes} AS segments, (n + {_STEP - 1}) // {_STEP} AS batches, greatest((n + {_STEP - 1}) // {_STEP} - 1, 0) * {SMALL.window - 1} AS halo_bytes FROM d"
    )
)
def segment_plans(spark, sf_dir):
    return segment_plan(docs(spark, sf_dir), SMALL_SEGMENTS, SMALL)


_N_BATCHES = f"((n + k * {SMALL_SEGMENTS.bytes} - 1) // (k * {SMALL_SEGMENTS.bytes}))"


@query(Q.streams(f"SELECT k::INT AS batch, sum({_N_BATCHES})::BIGINT AS batches, sum(greatest({_N_BATCHES} - 1, 0) * {SMALL.window - 1})::BIGINT AS halo_bytes FROM d, (VALUES (1), (2), (4), (8), (16)) b(k) GROUP BY k"))
def batch_ablation(spark, sf_dir):
    """Rows of work and halo bytes by the number of segments that share a halo."""
    out = None
    for k in (1, 2, 4, 8, 16):
        one = segment_plan(docs(spark, sf_dir), SegmentSpec(SMALL_SEGMENTS.bytes, k), SMALL).agg(F.lit(k).alias("batch"), F.sum("batches").alias("batches"), F.sum("halo_bytes").alias("halo_bytes"))
        out = one if out is None else out.unionByName(one)
    return out


@query(
    Q.two_stage(
        f"""SELECT (SELECT sum(n)::BIGINT FROM d) AS n_bytes, sum(CASE WHEN stop >= greatest(start + {SMALL.min}, {SMALL.window}) THEN stop - greatest(start + {SMALL.min}, {SMALL.window}) + {SMALL.window} ELSE 0 END)::BIGINT AS sequential_bytes,
        (SELECT sum(greatest(n - {SMALL.window - 1}, 0))::BIGINT FROM d) AS two_stage_windows, (SELECT sum(greatest((n + {_STEP - 1}) // {_STEP} - 1, 0) * {SMALL.window - 1})::BIGINT FROM d) AS halo_bytes FROM k"""
    )
)
def hash_cost(spark, sf_dir):
    return M.hash_cost(exact(spark, sf_dir), docs(spark, sf_dir), SMALL, SMALL_SEGMENTS)


@query()
def scan_cost_by_word(spark, sf_dir):
    """Tests of stage 2 over bit arrays for word sizes 1, 8, 32, 64 and 512: each stream is scanned at every size."""
    import numpy as np
    import pyarrow as pa

    from ..operators.select import with_lengths

    s = docs(spark, sf_dir)

    def count(group: pa.Table) -> pa.Table:
        pos = np.sort(group.column("pos").drop_null().to_numpy())
        n = group.column("n_bytes").drop_null()[0].as_py()
        rows = [(w, *scan_bits(pack_bits(pos, n), n, SMALL, w)[1].values()) for w in (1, 8, 32, 64, 512)]
        return pa.table({"word": pa.array([r[0] for r in rows], pa.int32()), "words": pa.array([r[1] for r in rows], pa.int64()), "bits": pa.array([r[2] for r in rows], pa.int64())})

    each = with_lengths(stage1(spark, sf_dir), s).groupBy("stream_id").applyInArrow(count, "word int, words long, bits long")
    return each.groupBy("word").agg(F.sum("words").alias("word_tests"), F.sum("bits").alias("bit_tests"))


@query(Q.two_stage("SELECT count(*) AS common, 0::BIGINT AS only_a, 0::BIGINT AS only_b FROM k"))
def invariability(spark, sf_dir):
    """Cuts of the two-stage chunker against the sequential ones: none may stand on one side only."""
    return M.cut_diff(exact(spark, sf_dir), B.sequential(docs(spark, sf_dir), SMALL))


_BOTH = f"""WITH a AS (SELECT * FROM (WITH RECURSIVE {Q.cuts(SMALL, SMALL_SEGMENTS.bytes, alone=True)} SELECT k.stream_id, stop, cut_kind, n FROM k JOIN d USING (stream_id))),
x AS (SELECT * FROM (WITH RECURSIVE {Q.cuts(SMALL)} SELECT stream_id, stop FROM k))"""


@query(f"""{_BOTH}
SELECT count(*) FILTER (WHERE a.stop IS NOT NULL AND x.stop IS NOT NULL) AS common, count(*) FILTER (WHERE x.stop IS NULL) AS only_a, count(*) FILTER (WHERE a.stop IS NULL) AS only_b
FROM a FULL JOIN x ON a.stream_id = x.stream_id AND a.stop = x.stop""")
def segment_parallel_difference(spark, sf_dir):
    """Cuts of the segment-parallel baseline against the exact ones: common, only there, only here."""
    return M.cut_diff(B.segment_parallel(docs(spark, sf_dir), SMALL, SMALL_SEGMENTS), exact(spark, sf_dir))


@query(f"""{_BOTH},
met AS (SELECT stream_id, stop FROM a JOIN x USING (stream_id, stop))
SELECT a.stream_id, a.stop AS edge, min(met.stop) - a.stop AS distance FROM a LEFT JOIN met ON met.stream_id = a.stream_id AND met.stop > a.stop WHERE a.cut_kind = 'segment' GROUP BY a.stream_id, a.stop""")
def resync_distances(spark, sf_dir):
    """Bytes from each segment edge to the next cut that both chunkers share (null: none is left)."""
    return M.resync_distance(B.segment_parallel(docs(spark, sf_dir), SMALL, SMALL_SEGMENTS), exact(spark, sf_dir), SMALL_SEGMENTS.bytes)


@query(
    Q.two_stage(
        f"SELECT k.stream_id, s * {SMALL_SEGMENTS.bytes} AS edge, k.start, k.stop AS \"end\" FROM k, unnest(range(start // {SMALL_SEGMENTS.bytes} + 1, (stop - 1) // {SMALL_SEGMENTS.bytes} + 1)) AS r(s)"
    )
)
def straddling_chunks(spark, sf_dir):
    """Chunks that lie over a segment edge; the range join is an explode of segment numbers."""
    z = SMALL_SEGMENTS.bytes
    over = exact(spark, sf_dir).where(f"start div {z} < (end - 1) div {z}")
    return over.select("stream_id", F.explode(F.expr(f"transform(sequence(start div {z} + 1, (end - 1) div {z}), s -> s * {z})")).alias("edge"), "start", "end")


@query(
    Q.two_stage(
        f"""SELECT e.stream_id, e.edge, max(k.stop) AS entry_cut FROM (SELECT stream_id, s * {SMALL_SEGMENTS.bytes} AS edge FROM d, unnest(range(0, (n + {SMALL_SEGMENTS.bytes - 1}) // {SMALL_SEGMENTS.bytes})) AS r(s)) e
        LEFT JOIN k ON k.stream_id = e.stream_id AND k.stop <= e.edge GROUP BY ALL"""
    )
)
def segment_entry_cut(spark, sf_dir):
    """Last cut at or before each segment's start: an as-of join as a union and a running last value."""
    z = SMALL_SEGMENTS.bytes
    edges = docs(spark, sf_dir).where("n_bytes > 0").select("stream_id", F.explode(F.expr(f"sequence(0L, n_bytes - 1, {z}L)")).alias("at"), F.lit(None).cast("long").alias("cut"), F.lit(1).alias("kind"))
    cuts = exact(spark, sf_dir).select("stream_id", F.col("end").alias("at"), F.col("end").alias("cut"), F.lit(0).alias("kind"))
    w = Window.partitionBy("stream_id").orderBy("at", "kind").rowsBetween(Window.unboundedPreceding, 0)
    return edges.unionByName(cuts).withColumn("entry_cut", F.last("cut", ignorenulls=True).over(w)).where("kind = 1").select("stream_id", F.col("at").alias("edge"), "entry_cut")


@query(
    f"""WITH x AS (SELECT * FROM (WITH RECURSIVE {Q.cuts(SMALL)} SELECT stream_id, stop FROM k)),
a AS (SELECT * FROM (WITH RECURSIVE {Q.cuts(SMALL, SMALL_SEGMENTS.bytes, alone=True)} SELECT stream_id, stop FROM k)),
r AS (SELECT * FROM (WITH RECURSIVE {Q.cuts(SMALL, SMALL_SEGMENTS.bytes)} SELECT stream_id, stop FROM k)),
same AS (SELECT NOT EXISTS ((FROM a EXCEPT FROM x) UNION ALL (FROM x EXCEPT FROM a)) AS alone, NOT EXISTS ((FROM r EXCEPT FROM x) UNION ALL (FROM x EXCEPT FROM r)) AS blind)
SELECT approach, CASE approach WHEN 'segment_parallel' THEN alone WHEN 'regional_loss' THEN blind ELSE true END AS keeps_chunks, many_cores, vector_lanes, gpu
FROM same, (VALUES ('sequential', false, false, 'n/a'), ('file_parallel', false, false, 'n/a'), ('segment_parallel', true, false, 'n/a'), ('regional_loss', true, true, 'n/a'), ('two_stage', true, true, 'n/a')) t(approach, many_cores, vector_lanes, gpu)"""
)
def capabilities(spark, sf_dir):
    """Which approach keeps the sequential chunks is measured, not stated: its cuts are compared with the sequential ones."""
    s = docs(spark, sf_dir)
    base = B.sequential(s, SMALL)
    cuts = {"sequential": base, "file_parallel": B.file_parallel(s, SMALL), "segment_parallel": B.segment_parallel(s, SMALL, SMALL_SEGMENTS), "regional_loss": B.regional_loss(s, SMALL, SMALL_SEGMENTS), "two_stage": exact(spark, sf_dir)}
    marks = None
    for name, c in cuts.items():
        one = M.checksum(c).select(F.lit(name).alias("approach"), F.struct("mark", "total", "chunks").alias("mark"))
        marks = one if marks is None else marks.unionByName(one)
    reference = M.checksum(base).select(F.struct("mark", "total", "chunks").alias("exact_mark"))
    known = spark.createDataFrame([(a, c, v, g) for a, _, c, v, g in B.capabilities()], "approach string, many_cores boolean, vector_lanes boolean, gpu string")
    return marks.join(F.broadcast(reference)).join(F.broadcast(known), "approach").select("approach", (F.col("mark") == F.col("exact_mark")).alias("keeps_chunks"), "many_cores", "vector_lanes", "gpu")
