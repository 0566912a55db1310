import hashlib
import time
from collections import Counter
from pathlib import Path

import pytest
from pyspark.sql import functions as F

from chunkflow.operators.select import cuts_sparse, entry_map
from chunkflow.plans import experiments as E
from chunkflow.rollhash.kernels import match_ends
from chunkflow.scratch import Scratch, scratch_dir
from chunkflow.sources import bins as B
from chunkflow.sources.streams import SETS, generations, set_rows
from chunkflow.spec import SMALL

SF = "/root/testdata/sf0.01"


def test_generations_from_small_bins_equal_whole_ones(spark, monkeypatch):
    """Many bins and groups, with edits at their edges: digests, chunks and ratios are those of generations held whole."""
    monkeypatch.setattr(B, "BIN_BYTES", 700)
    whole = {r.version: bytes(r.payload) for r in generations(spark, SF, "customer").collect()}
    got = {r.version: (r.n_bytes, r.digest) for r in B.generation_digests(spark, SF, "customer").collect()}
    assert got == {v: (len(b), hashlib.sha1(b).hexdigest()) for v, b in whole.items()}
    spec, other = SMALL, SMALL.with_(min=200, avg=128, max=300)
    configs = [("a", spec, 512), ("b", spec, 1024), ("c", other, 1024)]
    rows = E.sweep(spark, SF, ("customer",), configs)
    found = rows.collect()
    for version, body in whole.items():
        for config, s, size in configs:
            at = match_ends(body, s)
            for method, cuts in (("two_stage", cuts_sparse(at, len(body), s)), ("segment_parallel", E.segment_cuts(at, len(body), s, size))):
                want = sorted((a, b - a, hashlib.sha1(body[a:b]).hexdigest()) for a, b in zip([0, *cuts[:-1]], cuts))
                assert sorted((r.start, r.len, r.fp) for r in found if (r.version, r.config, r.method) == (version, config, method)) == want
    ratios = E.swept_ratios(spark, SF, ("customer",), configs)
    assert {r.files for r in ratios.collect()} == {len(whole)}
    assert sorted(E.loss_of(ratios).collect()) == sorted(E.loss(rows).collect())


def test_bins_hold_rows_once_whatever_the_keys(spark, monkeypatch):
    """What is stored does not grow with the generations; one key for all rows and a far one make no large bin."""
    monkeypatch.setattr(B, "BIN_BYTES", 500)
    rows = spark.createDataFrame([(7, "x" * (i % 50) + "é") for i in range(400)] + [(1 << 31, "far")], "k long, t string")
    scratch = Scratch(spark, "test")
    bins = B.binned(rows, 6, 3, scratch)
    n = rows.agg(F.sum(F.octet_length("t") + 1)).first()[0]
    assert bins.agg(F.sum("raw")).first()[0] == n and bins.agg(F.max("raw")).first()[0] < 600
    assert B.binned(rows.where("k < 0"), 6, 3, scratch).count() == 0


def test_digests_shuffle_each_bin_once_and_sort_stretches_only(spark):
    """All lanes read one shuffle of the bins as they are, and no task sorts what is more than a stretch of them."""
    got = B.generation_digests(spark, SF, "customer")
    assert got.count() == SETS["customer"].versions
    plan = got._jdf.queryExecution().executedPlan().toString()
    assert "Generate" not in plan and "Coalesce 1" in plan
    got.collect()
    plan = got._jdf.queryExecution().executedPlan().toString().split("== Initial Plan ==")[0]
    assert plan.count("MapInArrow") == B.LANES and plan.count("ReusedExchange") == B.LANES - 1


def test_bins_before_their_turn_wait_for_it(spark, monkeypatch):
    monkeypatch.setattr(B, "BIN_BYTES", 500)
    s = SETS["customer"]
    rows = B.binned(set_rows(spark, SF, "customer"), s.versions, s.slots, Scratch(spark, "test")).toArrow().sort_by("bin")
    counts = sorted(Counter(b >> 32 for b in rows.column("bin").to_pylist()).items())
    assert len(counts) > 1 and rows.num_rows > 20
    digests = [B._digests(range(1, s.versions, 2), counts)(order.to_batches(7)) for order in (rows, rows.take(list(range(9, rows.num_rows)) + list(range(9))), rows.take(list(range(rows.num_rows))[::-1]))]
    found = [[b.to_pylist() for b in d] for d in digests]
    assert len(found[0][0]) == 3 and found[0] == found[1] == found[2]
    with pytest.raises(RuntimeError, match="not whole"):
        list(B._digests(range(1), counts)(rows.slice(1).to_batches()))


def test_matches_around_edits(spark):
    base = bytes(range(65, 91)) * 40
    hits = [(0, 3, 0, b""), (30, 31, 1, b"longer than it was"), (32, 60, 1, b"y"), (60, 61, 2, b""), (1000, 1040, 0, b"z" * 9)]
    one = B.Bin({"base": B.pa.compress(base, "zstd", asbytes=True), "raw": len(base), "at": [h[0] for h in hits], "upto": [h[1] for h in hits], "slot": [h[2] for h in hits], "after": [h[3] for h in hits], "sizes": []})
    tests = [SMALL.with_(avg=8, window=w, min=64) for w in (1, 5, 16, 300)]
    both = B.Stretch([one, one], tests)
    for v in range(4):
        body, found = both.generation(v, 0, 2)
        want = base
        for a, b, s, after in reversed(hits):
            want = want[:a] + after + want[b:] if s <= v else want
        assert body == want * 2
        for t in tests:
            assert found[B.match_test(t)].tolist() == match_ends(body, t).tolist()


def test_entry_maps_share_their_walks():
    spec = SMALL.with_(min=5, max=20)
    at = [3, 7, 8, 11, 19, 24, 26, 40, 61, 66, 90, 93]
    for p in range(spec.max):
        lo, hi, first, last, cuts = next(x for x in entry_map(at, spec) if x[0] <= p <= x[1])
        got = [c for c in cuts_sparse([x + spec.max for x in at], at[-1] + spec.max, spec, p)]
        kept = [c - spec.max for c in got if c - spec.max in at]
        assert (first, last) == (kept[0], kept[-1]) and cuts == sum(first < c - spec.max <= last for c in got)


def _shuffle_blocks(spark) -> int:
    kept = spark._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().getAllBlocks()
    return sum(str(kept.apply(i)).startswith("shuffle_") for i in range(kept.size()))


def test_a_sweep_right_after_a_table_frees_its_shuffle(spark):
    scratch = Scratch(spark, "test")
    scratch.sweep()
    before = _shuffle_blocks(spark)
    for k in range(3):
        rows = spark.range(50_000).repartition(7, "id")
        scratch.keep(rows, f"rows{k}")
        assert _shuffle_blocks(spark) > before
        scratch.sweep()
        for _ in range(30):  # files go beside the caller
            if _shuffle_blocks(spark) <= before:
                break
            time.sleep(0.1)
        assert _shuffle_blocks(spark) <= before


def test_counted_sets_leave_no_bins_behind(spark):
    """Once a set's chunks are counted, its bins and who owns them are gone from the disk, before the next set makes its own."""
    root = Path(scratch_dir(spark).removeprefix("file://"))
    before = set(root.glob("sweep-*"))
    ratios = E.swept_ratios(spark, SF, ("customer",), [("a", SMALL, 512)])
    assert [sorted(p.name for p in made.iterdir()) for made in set(root.glob("sweep-*")) - before] == [["counted"]]
    assert ratios.count() == 2


def test_bins_are_written_by_as_few_tasks_as_bytes_and_cores_need(spark, monkeypatch):
    """Shuffle partitions are not what decides: many would make many small files, few would make tasks sort too much."""
    rows = spark.range(3000).selectExpr("id AS k", "repeat('x', 50) AS t")
    kept = int(spark.conf.get("spark.sql.shuffle.partitions"))
    cores = 2 * spark.sparkContext.defaultParallelism
    try:
        for partitions, most, want in ((64, B.SORT_BYTES, cores), (1, 51 * 3000 // (3 * cores), 3 * cores)):
            spark.conf.set("spark.sql.shuffle.partitions", partitions)
            monkeypatch.setattr(B, "SORT_BYTES", most)
            scratch = Scratch(spark, "test")
            bins = B.binned(rows, 6, 3, scratch)
            files = len(list(Path(scratch.root.removeprefix("file://"), "bins").glob("part-*")))
            assert want // 2 <= files <= want + 1 and bins.agg(F.sum("raw")).first()[0] == 51 * 3000
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", kept)


def test_long_rows_are_packed_in_small_batches(spark, monkeypatch):
    """What is sent to a worker at once is bounded by bytes, not only by rows; the session's own setting stays."""
    pack, before = B._pack, spark.conf.get(B._BATCH)

    def watched(versions, bin_bytes):
        def mapper(batches):
            def small():
                for b in batches:
                    assert b.num_rows == 1 or b.nbytes < 3 << 20
                    yield b

            yield from pack(versions, bin_bytes)(small())

        return mapper

    monkeypatch.setattr(B, "_pack", watched)
    monkeypatch.setattr(B, "BATCH_BYTES", 1 << 20)
    rows = spark.range(64).selectExpr("id * 3 AS k", "repeat('x', 500000) AS t")
    assert B.binned(rows, 6, 3, Scratch(spark, "test")).agg(F.sum("raw")).first()[0] == 64 * 500001
    assert spark.conf.get(B._BATCH) == before


def test_a_sweep_ends_when_the_shuffles_of_its_tables_are_gone(spark, monkeypatch):
    """Two rounds may be too few: here a shuffle goes in the fourth."""
    scratch, rounds = Scratch(spark, "test"), []
    scratch.keep(spark.range(5000).repartition(5, "id"), "rows")
    assert len(scratch.shuffles) == 1
    last = set(scratch.shuffles)
    monkeypatch.setattr(Scratch, "_registered", lambda self: last if len(rounds) < 4 else set())
    monkeypatch.setattr(time, "sleep", rounds.append)
    scratch.sweep()
    assert not scratch.shuffles and len(rounds) == 4
