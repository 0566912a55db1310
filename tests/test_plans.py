import random

import pytest
from pyspark.sql import functions as F

from chunkflow.operators import dedup as D
from chunkflow.operators import metrics as M
from chunkflow.operators.allocation import allocate
from chunkflow.operators.bitmap import bitmap_bytes, pack_bits
from chunkflow.operators.joins import salted_join, side_by_side
from chunkflow.operators.two_stage import two_stage
from chunkflow.plans.registry import QUERIES
from chunkflow.sources.store import write_bucketed
from chunkflow.sources.streams import read_records
from chunkflow.spec import SMALL, SegmentSpec


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def hot(spark):
    """A third of all rows hold one chunk."""
    return spark.range(9000).select(F.when(F.col("id") % 3 == 0, F.lit("zero")).otherwise(F.concat(F.lit("f"), F.col("id") % 500)).alias("fp"), F.col("id").alias("start"), F.lit("s").alias("stream_id"), F.lit(10).cast("long").alias("len"))


def test_salted_join_spreads_a_hot_key(spark):
    left, right = hot(spark), D.build_index(hot(spark)).select("fp", "refs")
    got = salted_join(left, right, "fp", 8)
    assert sorted(map(tuple, got.select("fp", "start", "refs").collect())) == sorted(map(tuple, left.join(right, "fp").select("fp", "start", "refs").collect()))
    held = left.withColumn("salt_", F.pmod(F.xxhash64("start", "stream_id", "len"), F.lit(8))).where("fp = 'zero'").groupBy("salt_").count().collect()
    assert len(held) == 8 and max(r["count"] for r in held) < 600


def test_hot_chunk_is_aggregated_not_sorted(spark):
    found = D.stored_or_reference(hot(spark))
    assert "Window" not in plan(found) and found.where("stored").count() == D.build_index(hot(spark)).count()


def test_sort_aggregate_and_no_global_sort(spark):
    """A group's first binary value has no hash buffer, so Spark sorts inside partitions; no plan of the engine sorts a table as a whole."""
    df = spark.createDataFrame([("a", bytearray(b"1")), ("a", bytearray(b"1"))], "fp string, data binary")
    assert "SortAggregate" in plan(D.store(df)) or "ObjectHashAggregate" in plan(D.store(df))
    s = spark.createDataFrame([("s", 3, bytearray(b"abc"))], "stream_id string, n_bytes long, payload binary")
    for method in ("sparse", "catalyst", "parallel"):
        assert "rangepartitioning" not in plan(two_stage(s, SMALL, SegmentSpec(64), method=method))


def test_bucketed_index_is_not_shuffled(spark):
    write_bucketed(D.build_index(hot(spark)), "chunk_index", 4)
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        joined = hot(spark).join(spark.table("chunk_index"), "fp", "left_anti")
        assert joined.count() == 0
        final = plan(joined)
        assert final.count("Exchange hashpartitioning") == 1 and "Bucketed: true" in final  # only the new chunks move
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
        spark.sql("DROP TABLE chunk_index")


def test_share_matrix_has_no_cap(spark):
    r = random.Random(1)
    rows = [(f"c{i}", f"g{g}", 5) for i in range(60) for g in r.sample(range(30), r.randint(1, 6))] + [("hot", f"g{g}", 7) for g in range(30)] + [("hot", None, 7)]
    df = spark.createDataFrame(rows, "fp string, g string, len long")
    want = {}
    for i in {x[0] for x in rows}:
        held = sorted({x[1] for x in rows if x[0] == i and x[1]})
        for a in held:
            for b in held:
                if a < b:
                    n, k = want.get((a, b), (0, 0))
                    want[a, b] = (n + (7 if i == "hot" else 5), k + 1)
    assert {(x.a, x.b): (x.shared_bytes, x.shared_chunks) for x in D.share_matrix(df, "g").collect()} == want


def test_jobs_run_side_by_side(spark):
    got = side_by_side(spark, {f"j{i}": lambda i=i: spark.range(1000 * (i + 1)).count() for i in range(4)}, 4)
    assert got == {f"j{i}": 1000 * (i + 1) for i in range(4)}
    with pytest.raises(ZeroDivisionError):
        side_by_side(spark, {"bad": lambda: 1 // 0})


def test_allocation_equals_brute_force(spark):
    r = random.Random(4)
    jobs = [(i, r.randint(1, 60)) for i in range(40)]
    df = spark.createDataFrame(jobs, "job long, weight long")
    for policy in ("single", "even", "priority"):
        for cores in (3, 40, 129):
            got = {x.job: x.cores for x in allocate(df, cores, policy).collect()}
            if policy == "single":
                lucky = sorted(jobs, key=lambda j: (-j[1], j[0]))[:cores]
                assert got == {j: int((j, w) in lucky) for j, w in jobs}
                continue
            weight = {j: 1 if policy == "even" else w for j, w in jobs}
            total = sum(weight.values())
            share = {j: w * cores // total for j, w in weight.items()}
            rest = sorted(jobs, key=lambda j: (-round(weight[j[0]] * cores / total - share[j[0]], 9), -j[1], j[0]))[: cores - sum(share.values())]
            assert got == {j: share[j] + int(any(j == x for x, _ in rest)) for j, _ in jobs} and sum(got.values()) == cores


def test_small_measures(spark, sf, tmp_path):
    assert bitmap_bytes(9) == 2 == len(pack_bits([1], 9)) and M.throughput(2_000_000, 2) == 1
    exact, near = QUERIES["distinct_chunks"](spark, sf).first(), QUERIES["approx_distinct_chunks"](spark, sf).first()
    assert near.chunks == exact.chunks and abs(near.unique_chunks / exact.unique_chunks - 1) < 0.1
    (tmp_path / "r.json").write_text('{"k": 1, "v": "a"}\n{"k": 1, "v": "b"}\n{"k": 2, "v": null}\n')
    got = {r.stream_id: bytes(r.payload).decode() for r in read_records(spark, str(tmp_path / "r.json"), "json", "k").collect()}
    assert got == {"1": '{"k":1,"v":"a"}\n{"k":1,"v":"b"}', "2": '{"k":2}'}


def test_hash_cost_model_reads_the_documents(spark, sf):
    """The closed form on given bytes: every document counts once for each setting."""
    rows = QUERIES["hash_cost_model"](spark, sf).collect()
    total = spark.read.parquet(f"{sf}/documents.parquet").agg(F.sum(F.octet_length("text"))).first()[0]
    for name in ("published", "published_min8k", "scaled"):
        mine = [r for r in rows if r.spec == name]
        assert sum(r.n_bytes for r in mine) == total and all(abs(r.hashed_bytes - r.n_bytes * r.hashed_share) <= 1 + r.n_bytes * 1e-6 for r in mine)
