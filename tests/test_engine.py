import hashlib
import os
import random

import pytest
from pyspark.sql import functions as F

from chunkflow.functions.register import register
from chunkflow.operators import baselines as B
from chunkflow.operators import dedup as D
from chunkflow.operators import metrics as M
from chunkflow.operators.allocation import allocate
from chunkflow.operators.candidates import candidates, candidates_catalyst
from chunkflow.operators.payload import bytes_of_files, digests_of_files, with_bytes
from chunkflow.operators.segments import segment_plan, segmentize
from chunkflow.operators.select import cuts_sparse
from chunkflow.operators.two_stage import chunk, choose, two_stage, two_stage_files
from chunkflow.rollhash.kernels import match_ends
from chunkflow.sources import store
from chunkflow.sources.streams import document_streams, generations, read_files, read_text_streams
from chunkflow.spec import SMALL, ChunkSpec, SegmentSpec

SPEC = ChunkSpec(16, 32, 128, window=8)


@pytest.fixture(scope="module")
def raw():
    r = random.Random(11)
    same = r.randbytes(700)
    return {"empty": b"", "short": b"abc", "window": r.randbytes(8), "max": r.randbytes(128), "zeros": bytes(1000), "long": r.randbytes(5000), "again": same + b"x" + same, "text": ("äöü€ " * 300).encode()}


@pytest.fixture(scope="module")
def streams(spark, raw):
    return spark.createDataFrame([(k, len(v), bytearray(v)) for k, v in raw.items()], "stream_id string, n_bytes long, payload binary").cache()


def rows(df):
    return sorted((tuple(r) for r in df.select("stream_id", "chunk_no", "start", "end", "len", "cut_kind").collect()))


@pytest.fixture(scope="module")
def expected(raw):
    out = []
    for k, v in raw.items():
        a = 0
        at = set(match_ends(v, SPEC, "scalar").tolist())
        for i, c in enumerate(cuts_sparse(sorted(at), len(v), SPEC)):
            kind = "hash" if c in at and c - a >= SPEC.min else "max" if c - a == SPEC.max else "eof"
            out.append((k, i, a, c, c - a, kind))
            a = c
    return sorted(out)


@pytest.mark.parametrize("seg", [SegmentSpec(7, 1), SegmentSpec(8, 3), SegmentSpec(64, 2, "left"), SegmentSpec(1 << 20), SegmentSpec(count=16)])
def test_any_segmentation_gives_the_sequential_chunks(streams, expected, seg):
    assert rows(two_stage(streams, SPEC, seg)) == expected


@pytest.mark.parametrize("kw", [{"method": "bits", "word": 32}, {"method": "catalyst"}, {"method": "parallel", "range_bytes": 64}, {"kernel": "lanes"}, {"kernel": "scalar"}])
def test_all_methods_agree(streams, expected, kw):
    assert rows(two_stage(streams, SPEC, SegmentSpec(256, 2), **kw)) == expected


def test_one_stream_is_hashed_by_many_tasks(spark):
    """Eight segments of a single row are dealt to eight tasks; ids that repeat are refused."""
    body = random.Random(1).randbytes(8000)
    one = spark.createDataFrame([("s", 8000, bytearray(body))], "stream_id string, n_bytes long, payload binary")
    dealt = segmentize(one, SegmentSpec(1000, 1), SPEC).repartition(8).select(F.spark_partition_id().alias("p"))
    assert len({r.p for r in dealt.collect()}) == 8
    for method in ("sparse", "parallel"):
        kw = {"range_bytes": 512} if method == "parallel" else {}
        assert [r.end for r in two_stage(one, SPEC, SegmentSpec(1000, 1), method=method, tasks=8, **kw).orderBy("end").collect()] == cuts_sparse(match_ends(body, SPEC), 8000, SPEC)
        with pytest.raises(Exception, match="share one id"):
            two_stage(one.unionAll(one), SPEC, method=method, **kw).collect()
    plain = two_stage(one, SPEC, SegmentSpec(1000, 1), tasks=8)
    assert rows(chunk(one, SPEC, "SFMS", SegmentSpec(1000, 1))) == rows(plain)
    assert rows(chunk(one, SPEC, "SFSS", SegmentSpec(1000, 1))) == rows(B.segment_parallel(one, SPEC, SegmentSpec(1000, 1)))


def test_files_of_any_size_by_ranges(spark, raw, tmp_path):
    """Cuts, digests and bytes of files, each range read in place; no exchange holds a body."""
    for k, v in raw.items():
        (tmp_path / k).write_bytes(v)
    for seg in (SegmentSpec(100, 2), SegmentSpec(1 << 20)):
        cut = two_stage_files(spark, str(tmp_path), SPEC, seg, range_bytes=300)
        fps = digests_of_files(cut, read_bytes=512)
        got = sorted((os.path.basename(r.stream_id), r.start, r.end, r.fp) for r in fps.collect())
        want = []
        for k, v in raw.items():
            a = 0
            for c in cuts_sparse(match_ends(v, SPEC), len(v), SPEC):
                want.append((k, a, c, hashlib.sha1(v[a:c]).hexdigest()))
                a = c
        assert got == sorted(want)
    plan = fps._jdf.queryExecution().executedPlan().toString()
    assert all("body" not in line for line in plan.splitlines() if "Exchange" in line)
    assert all(bytes(r.data) == raw[os.path.basename(r.stream_id)][r.start : r.end] for r in bytes_of_files(cut, 512).collect())


@pytest.mark.parametrize("mode", ["SFMS", "MFMS", "MFSS"])
def test_modes_and_planner(streams, expected, mode):
    assert rows(chunk(streams, SPEC, mode, SegmentSpec(100))) == expected
    assert rows(choose(streams, SPEC, SegmentSpec(100), task_bytes=900, range_bytes=200)) == expected


def test_sequential_forms(spark, streams, expected):
    assert rows(B.sequential(streams, SPEC)) == expected
    found = candidates(segmentize(streams, SegmentSpec(), SPEC), SPEC)
    old = spark.conf.get("spark.sql.cteRecursionLevelLimit")
    spark.conf.set("spark.sql.cteRecursionLevelLimit", "2000")
    got = sorted((r.stream_id, r.chunk_no, r.start, r.end, r.len) for r in B.sequential_sql(spark, found, streams, SPEC).collect())
    spark.conf.set("spark.sql.cteRecursionLevelLimit", old)
    assert got == sorted(e[:5] for e in expected)
    assert sorted(map(tuple, candidates_catalyst(streams, SPEC).collect())) == sorted(map(tuple, found.collect()))


def test_segment_parallel_and_edge_blind_differ_but_partition(streams, raw):
    for found in (B.segment_parallel(streams, SPEC, SegmentSpec(256)), B.regional_loss(streams, SPEC, SegmentSpec(256))):
        sizes = {r[0]: r[1] for r in found.groupBy("stream_id").agg(F.sum("len")).collect()}
        assert sizes == {k: len(v) for k, v in raw.items() if v}
    exact = two_stage(streams, SPEC)
    assert M.cut_diff(B.segment_parallel(streams, SPEC, SegmentSpec(256)), exact).first().only_a > 0
    assert rows(B.segment_parallel(streams, SPEC, SegmentSpec(1 << 20))) == rows(exact)
    assert tuple(M.cut_diff(two_stage(streams, SPEC, SegmentSpec(64)), exact).first())[1:] == (0, 0)
    d = M.resync_distance(B.segment_parallel(streams, SPEC, SegmentSpec(1024)), exact, 1024).where("stream_id = 'long'").collect()
    assert len(d) == 4 and all(x.distance is None or x.distance >= 0 for x in d)


def test_payload_leaves_the_plan_after_stage_one(streams):
    plan = two_stage(streams, SPEC, SegmentSpec(256))._jdf.queryExecution().executedPlan().toString()
    exchange = plan[: plan.index("MapInArrow")]
    assert "payload" not in exchange.split("Exchange")[1] and "body" not in exchange


def test_dedup_restore_and_garbage(spark, streams, raw, tmp_path):
    fps = with_bytes(streams, SPEC).withColumn("fp", F.sha1("data")).cache()
    assert "Exchange" not in with_bytes(streams, SPEC)._jdf.queryExecution().executedPlan().toString()
    pieces = sorted((r.stream_id, r.start, bytes(r.payload)) for r in D.restore_ranges(fps.drop("data"), D.store(fps), 700).collect())
    assert {k: b"".join(p for i, _, p in pieces if i == k) for k in raw if raw[k]} == {k: v for k, v in raw.items() if v} and len(pieces) > len(raw)
    for r in fps.collect():
        assert bytes(r.data) == raw[r.stream_id][r.start : r.end] and r.fp == hashlib.sha1(bytes(r.data)).hexdigest()
    store.write_store(D.store(fps), str(tmp_path / "store"))
    store.write_recipes(D.recipes(fps).withColumn("version", F.lit(1)), str(tmp_path / "recipes"))
    back = D.restore(spark.read.parquet(str(tmp_path / "recipes")).drop("version"), store.read_store(spark, str(tmp_path / "store")))
    assert {r.stream_id: bytes(r.payload) for r in back.collect()} == {k: v for k, v in raw.items() if v}
    index = D.build_index(fps)
    fresh, grown, _ = D.ingest(fps, index)
    assert fresh.count() == 0 and grown.agg(F.sum("refs")).first()[0] == 2 * fps.count()
    total = D.dedup_ratio(fps).first()
    assert total.ratio > 1 and total.bytes == sum(map(len, raw.values()))
    dead = D.garbage(index, fps.where("stream_id <> 'long'")).count()
    assert dead == fps.where("stream_id = 'long'").select("fp").distinct().count()
    assert D.stored_or_reference(fps).where("stored").count() == total.unique_chunks
    same = B.fingerprinted(streams, SPEC)
    assert same.select("stream_id", "chunk_no", "fp").exceptAll(fps.select("stream_id", "chunk_no", "fp")).count() == 0


def test_cost_measures(streams, raw):
    cut = two_stage(streams, SPEC)
    c = M.hash_cost(cut, streams, SPEC, SegmentSpec(100, 2)).first()
    assert c.sequential_bytes == sum(B.sequential_scan(v, SPEC)[1] for v in raw.values())
    assert c.two_stage_windows == sum(max(len(v) - 7, 0) for v in raw.values())
    assert c.halo_bytes == segment_plan(streams, SegmentSpec(100, 2), SPEC).agg(F.sum("halo_bytes")).first()[0]
    assert abs(M.model_share(ChunkSpec(2048, 16384, 65536)) - 0.90) < 0.01 and abs(M.model_share(ChunkSpec(8192, 16384, 65536)) - 0.68) < 0.01
    assert M.speedup(2, 8) == 4 and M.efficiency(4, 2) == 2 and M.imbalance([1, 3]) == 1.5


def test_sources(spark, raw, tmp_path):
    for k, v in raw.items():
        (tmp_path / k).write_bytes(v)
    register(spark)
    got = spark.read.format("byte_ranges").option("path", str(tmp_path)).option("segmentBytes", 100).option("batch", 2).option("halo", 7).load()
    lengths = got.select("stream_id", "n_bytes").distinct()
    assert {os.path.basename(r.stream_id): r.n_bytes for r in lengths.collect()} == {k: len(v) for k, v in raw.items() if v}
    from chunkflow.operators.select import select_cuts

    cut = select_cuts(candidates(got, SPEC), lengths, SPEC)
    named = sorted((os.path.basename(r.stream_id), r.end) for r in cut.collect())
    assert named == sorted((k, c) for k, v in raw.items() for c in cuts_sparse(match_ends(v, SPEC), len(v), SPEC))
    assert {os.path.basename(r.stream_id): bytes(r.payload) for r in read_files(spark, str(tmp_path)).collect()} == {k: v for k, v in raw.items() if v}  # Spark skips empty files
    assert read_text_streams(spark, str(tmp_path / "text")).first().n_bytes == len(raw["text"])


def test_sql_surface(spark, streams, expected):
    register(spark)
    streams.createOrReplaceTempView("test_streams")
    got = spark.sql("SELECT s.stream_id, c.* FROM test_streams s, LATERAL cdc_chunks(s.payload, 16, 32, 128, 8) c")
    assert rows(got) == expected
    ends = spark.sql("SELECT stream_id, cdc_cuts(payload, 16, 32, 128, 8) AS c FROM test_streams").collect()
    assert sorted((r.stream_id, x) for r in ends for x in r.c) == sorted((e[0], e[3]) for e in expected)
    assert spark.sql("SELECT dedup_ratio_agg(fp, n) AS r FROM VALUES ('a', 2L), ('a', 2L), ('b', 4L) t(fp, n)").first().r == pytest.approx(8 / 6)


def test_allocation(spark):
    jobs = spark.createDataFrame([(1, 50), (2, 30), (3, 20)], "job long, weight long")
    get = lambda p, n: {r.job: r.cores for r in allocate(jobs, n, p).collect()}
    assert get("single", 2) == {1: 1, 2: 1, 3: 0} and get("even", 8) == {1: 3, 2: 3, 3: 2} and get("priority", 10) == {1: 5, 2: 3, 3: 2}


def test_trends_of_the_ratio_loss(spark, sf):
    from chunkflow.plans import experiments as E

    got = {(r.dataset, r.config): r.reduction_pct for r in E.loss(E.sweep(spark, "/root/testdata/sf0.01", ("pages", "conversations"), [(f"{k}K", E.SCALED, k << 10) for k in (32, 64, 128, 256)] + [(f"min{m}", E.SCALED.with_(min=m), E.SEGMENT) for m in (128, 1024)])).collect()}
    for name in ("pages", "conversations"):
        assert got[name, "32K"] > got[name, "64K"] > got[name, "128K"] > got[name, "256K"] > 0
        assert got[name, "min1024"] > got[name, "min128"]


def test_generations_by_segments_equal_whole_ones(spark, sf):
    """Bodies and exact cuts of generations that are never in one row."""
    from chunkflow.plans import experiments as E
    from chunkflow.sources.streams import generation_segments

    whole = {r.version: bytes(r.payload) for r in generations(spark, sf, "customer").collect()}
    got = {v: b"" for v in whole}
    for r in generation_segments(spark, sf, "customer", 700, 40).orderBy("version", "seg_start").collect():
        assert bytes(r.body) == whole[r.version][max(0, r.seg_start - 40) : r.seg_start + 700] and r.n_bytes == len(whole[r.version])
        got[r.version] += bytes(r.body)[r.seg_start - r.base :]
    assert got == whole
    for spec in (SMALL, SMALL.with_(min=200, max=300)):
        rows = E.sweep(spark, sf, ("customer",), [("a", spec, 512), ("b", spec, 1024)]).collect()
        for version, body in whole.items():
            cuts = cuts_sparse(match_ends(body, spec), len(body), spec)
            want = sorted((a, b - a, hashlib.sha1(body[a:b]).hexdigest()) for a, b in zip([0, *cuts[:-1]], cuts))
            for config, size in (("a", 512), ("b", 1024)):
                assert sorted((r.start, r.len, r.fp) for r in rows if (r.version, r.config, r.method) == (version, config, "two_stage")) == want
                alone = E.segment_cuts(match_ends(body, spec), len(body), spec, size)
                assert sorted(r.start + r.len for r in rows if (r.version, r.config, r.method) == (version, config, "segment_parallel")) == alone


def test_published_regression_numbers(spark):
    s = document_streams(spark, "/root/testdata/sf0.01").select("stream_id", "n_bytes", "payload")
    got = two_stage(s, SMALL, SegmentSpec(4096)).agg(F.count("*"), F.sum("end")).first()
    assert tuple(got) == (8506, 25315439)
    assert generations(spark, "/root/testdata/sf0.01", "events").count() == 10
