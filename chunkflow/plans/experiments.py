"""The experiments on version sets of the given tables."""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators.dedup import dedup_ratio
from ..operators.metrics import ratio_reduction
from ..operators.select import cuts_sparse, entry_map
from ..scratch import Scratch
from ..sources.bins import binned, layout, match_test, owned
from ..sources.streams import SETS, set_rows
from ..spec import PUBLISHED, PUBLISHED_DEDUP, SCALED, SCALED_DEDUP, ChunkSpec

SEGMENT = 128 << 10
#: Bytes of rows that a task makes its generations from, about.
GROUP_BYTES = 8 << 20
METHODS = ("two_stage", "segment_parallel")
#: The sets of the experiments; ``customer`` is a small one beside them that SQL can follow.
NAMES = ("documents", "pages", "conversations", "orders", "lineitem", "events")
Config = tuple[str, ChunkSpec, int]


def segment_cuts(at: np.ndarray, n: int, spec: ChunkSpec, segment: int) -> list[int]:
    """Cuts of the segment-parallel baseline from the stream's candidates: those whose window lies inside one segment count."""
    cuts: list[int] = []
    own = (at - spec.window) // segment == (at - 1) // segment
    at = at[own]
    edges = np.arange(0, n, segment)
    lo = np.searchsorted(at, edges, "right")
    hi = np.searchsorted(at, np.minimum(edges + segment, n), "right")
    for start, a, b in zip(edges.tolist(), lo, hi):
        cuts += [start + c for c in cuts_sparse(at[a:b] - start, min(segment, n - start), spec)]
    return cuts


def exact_cuts(at: np.ndarray, entry: int, start: int, end: int, n: int, spec: ChunkSpec) -> tuple[int, list[int]]:
    """(start of the first, ends) of the exact chunks that end in (start, end], from the last candidate cut ``entry`` at or before ``start`` and the matches ``at`` in between."""
    first = entry + (start - entry) // spec.max * spec.max
    cuts = cuts_sparse(at, end, spec, first)
    if cuts and end < n:  # the last one may be there only because the segment ends
        size = cuts[-1] - (cuts[-2] if len(cuts) > 1 else first)
        if size != spec.max and not (size >= spec.min and len(at) and at[-1] == cuts[-1]):
            cuts.pop()
    return first, cuts


def sweep(spark: SparkSession, sf_dir: str, names: tuple[str, ...], configs: list[Config]) -> DataFrame:
    """dataset, version, config, method, start, len, fp of both chunkers under every configuration, over generations of any size.

    Generations are made in tasks from bins of rows (``sources.bins``), each task all generations of its segments. A first pass maps each task's effect on a generation's last cut, a fold
    over one small row per task gives each its entry, and a second pass cuts and digests all chunks that end in the task's segments. Rows are shuffled, not generations."""
    return _each(_sweep_set(spark, sf_dir, name, configs, True) for name in names)


def swept_ratios(spark: SparkSession, sf_dir: str, names: tuple[str, ...], configs: list[Config]) -> DataFrame:
    """``dedup_ratio`` of ``sweep`` by dataset, config and method, with ``files``, the generations that are not empty. Tasks count equal chunks before anything is shuffled."""
    return _each(_ratios_of_set(spark, sf_dir, name, configs) for name in names)


def _each(parts) -> DataFrame:
    out = None
    for one in parts:
        out = one if out is None else out.unionByName(one)
    return out


def _ratios_of_set(spark: SparkSession, sf_dir: str, name: str, configs: list[Config]) -> DataFrame:
    columns = [(label, method) for label, _, _ in configs for method in METHODS]
    counted = _sweep_set(spark, sf_dir, name, configs, False)
    refs = [F.col("refs")[i] for i in range(len(columns))]
    unique = counted.where("fp is not null").groupBy("fp").agg(F.max("len").alias("len"), *(F.sum(r).alias(f"r{i}") for i, r in enumerate(refs)))
    one = lambda i: F.struct(
        *(F.lit(x).alias(c) for x, c in zip((name, *columns[i]), ("dataset", "config", "method"))), F.sum(f"r{i}").alias("chunks"), F.count_if(F.col(f"r{i}") > 0).alias("unique_chunks"),
        F.sum(F.col("len") * F.col(f"r{i}")).alias("bytes"), F.sum(F.when(F.col(f"r{i}") > 0, F.col("len"))).alias("stored_bytes"),
    )
    files = counted.where("version is not null").agg(F.count_distinct("version").alias("files"))
    got = unique.agg(F.array(*(one(i) for i in range(len(columns)))).alias("all")).select(F.explode("all").alias("x")).select("x.*").where("chunks > 0")
    return got.withColumn("ratio", F.round(F.col("bytes") / F.col("stored_bytes"), 6)).crossJoin(F.broadcast(files))


def _sweep_set(spark: SparkSession, sf_dir: str, name: str, configs: list[Config], each_chunk: bool) -> DataFrame:
    """Rows of chunks, or (fp, len, refs: chunks by config and method) of a task's distinct chunks and (version) of its generations."""
    unit = max(segment for _, _, segment in configs)
    if any(unit % segment for _, _, segment in configs):
        raise ValueError("segment sizes must divide the largest")
    specs = list(dict.fromkeys(spec for _, spec, _ in configs))
    halo = max(spec.max + spec.window for spec in specs)
    s = SETS[name]
    scratch = Scratch(spark, "sweep")
    bins = binned(set_rows(spark, sf_dir, name), s.versions, s.slots, scratch)
    total = bins.agg(F.sum("raw")).first()[0] or 0
    group_bytes = max(4 * unit, min(GROUP_BYTES, total // (2 * spark.sparkContext.defaultParallelism)))
    owners = scratch.keep(layout(bins, unit, halo, group_bytes).owners, "owners")
    pieces = bins.join(owners, "bin").select("g", "bin", "home", "place", "n_bytes", "raw", "sizes", "base", "at", "upto", "slot", "after")
    shape = "g long, version int, spec int, lo array<long>, hi array<long>, exit array<long>"

    def maps(group: pa.Table) -> pa.Table:
        rows = []
        for version, start, end, _, _, _, found in owned(group, specs, unit, halo):
            for i, spec in enumerate(specs):
                at = found[match_test(spec)]
                f = entry_map(at[at > start].tolist(), spec)
                rows.append((group.column("g")[0].as_py(), version, i, *([int(x[j]) for x in f] for j in (0, 1, 3))))
        longs = pa.list_(pa.int64())
        kinds = [pa.int64(), pa.int32(), pa.int32(), longs, longs, longs]
        return pa.Table.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows) if rows else [[]] * 6, kinds)], ["g", "version", "spec", "lo", "hi", "exit"])

    def fold(group: pa.Table) -> pa.Table:
        group, p, entries = group.sort_by("g"), 0, []
        most = specs[group.column("spec")[0].as_py()].max
        for lo, hi, ex in zip(*(group.column(c).to_pylist() for c in ("lo", "hi", "exit"))):
            entries.append(p)
            p = next((e for a, b, e in zip(lo, hi, ex) if a <= p % most <= b), p)
        return group.select(["g", "version", "spec"]).append_column("entry", pa.array(entries, pa.int64()))

    entries = pieces.groupBy("g").applyInArrow(maps, shape).groupBy("version", "spec").applyInArrow(fold, "g long, version int, spec int, entry long")

    def chunks(left: pa.Table, right: pa.Table):
        """(version, number of the config and method, [(start, end)], digest of a chunk)."""
        entry = {(v, k): e for v, k, e in zip(*(right.column(c).to_pylist() for c in ("version", "spec", "entry")))}
        for version, start, end, n, base, body, found in owned(left, specs, unit, halo):
            view, known, done = memoryview(body), {}, {}

            def digest(a: int, b: int) -> bytes:
                if (a, b) not in known:
                    known[a, b] = hashlib.sha1(view[a - base : b - base]).digest()
                return known[a, b]

            for i, (_, spec, segment) in enumerate(configs):
                at = found[match_test(spec)]
                at = at[at > start]
                if spec not in done:
                    done[spec] = exact_cuts(at, entry[version, specs.index(spec)], start, end, n, spec)
                first, cuts = done[spec]
                yield version, 2 * i, zip([first, *cuts[:-1]], cuts), digest
                alone = [start + c for c in segment_cuts(at - start, end - start, spec, segment)]
                yield version, 2 * i + 1, zip([start, *alone[:-1]], alone), digest

    def cut(left: pa.Table, right: pa.Table) -> pa.Table:
        rows = []
        for version, c, ends, digest in chunks(left, right) if left.num_rows else ():
            rows.extend((name, version, configs[c // 2][0], METHODS[c % 2], a, b - a, digest(a, b).hex()) for a, b in ends)
        kinds = [pa.string(), pa.int32(), pa.string(), pa.string(), pa.int64(), pa.int64(), pa.string()]
        return pa.Table.from_arrays([pa.array(x, k) for x, k in zip(zip(*rows) if rows else [[]] * 7, kinds)], ["dataset", "version", "config", "method", "start", "len", "fp"])

    def count(left: pa.Table, right: pa.Table) -> pa.Table:
        met, versions = {}, {}
        for version, c, ends, digest in chunks(left, right) if left.num_rows else ():
            versions[version] = True
            for a, b in ends:
                fp = digest(a, b)
                if fp not in met:
                    met[fp] = b - a, [0] * (2 * len(configs))
                met[fp][1][c] += 1
        n, k = len(met), len(versions)
        columns = [pa.array([None] * n + list(versions), pa.int32()), pa.array([*met, *[None] * k], pa.binary()), pa.array([x for x, _ in met.values()] + [None] * k, pa.int64()), pa.array([r for _, r in met.values()] + [None] * k, pa.list_(pa.int32()))]
        return pa.Table.from_arrays(columns, ["version", "fp", "len", "refs"])

    both = pieces.groupBy("g").cogroup(entries.groupBy("g"))
    if each_chunk:
        return both.applyInArrow(cut, "dataset string, version int, config string, method string, start long, len long, fp string")
    counted = scratch.keep(both.applyInArrow(count, "version int, fp binary, len long, refs array<int>"), "counted")
    for name in ("bins", "owners"):
        scratch.drop(name)  # what is returned reads the counts
    scratch.sweep()
    return counted


def loss(fps: DataFrame) -> DataFrame:
    """dataset, config, ratio (segment-parallel), base_ratio (two-stage, which is sequential), reduction_pct."""
    return loss_of(dedup_ratio(fps, ["dataset", "config", "method"]))


def loss_of(ratios: DataFrame) -> DataFrame:
    return ratio_reduction(ratios.where("method = 'segment_parallel'"), ratios.where("method = 'two_stage'"), ["dataset", "config"])


PUBLISHED_MB = 1 << 20
#: Configurations of the sweeps: at the scaled sizes, and at the published ones.
SEGMENTS = [(f"{k}K", SCALED, k << 10) for k in (16, 32, 64, 128, 256, 512)]
MINS = [(f"min{m}", SCALED.with_(min=m), SEGMENT) for m in (128, 256, 512, 1024)]
AVGS = [(f"avg{m}", SCALED.with_(avg=m), SEGMENT) for m in (1024, 2048, 4096)]
MAXES = [(f"max{m}", SCALED.with_(max=m), SEGMENT) for m in (4096, 8192, 16384)]
PUBLISHED_LOSS = [("4/8/12 KB, 1 MB", PUBLISHED_DEDUP, PUBLISHED_MB)]
PUBLISHED_SEGMENTS = [(f"{k} KB", PUBLISHED, k << 10) for k in (512, 1024, 2048)]
PUBLISHED_SIZES = [(f"{k} {v >> 10} KB", PUBLISHED.with_(**{k: v}), PUBLISHED_MB) for k, sizes in (("min", (1024, 2048, 4096, 8192)), ("avg", (8192, 16384, 32768)), ("max", (32768, 65536, 131072))) for v in sizes]


def ratio_loss(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ratio of the segment-parallel baseline against exact chunks, tight size limits."""
    return loss_of(swept_ratios(spark, sf_dir, NAMES, [("128K", SCALED_DEDUP, SEGMENT)]))


def ratio_loss_published(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same at the published sizes; tells something where generations are many segments long (sf0.1 on)."""
    return loss_of(swept_ratios(spark, sf_dir, NAMES, PUBLISHED_LOSS))


def segment_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Loss over segment sizes: falls as segments grow."""
    return loss_of(swept_ratios(spark, sf_dir, NAMES, SEGMENTS))


def segment_sweep_published(spark: SparkSession, sf_dir: str) -> DataFrame:
    return loss_of(swept_ratios(spark, sf_dir, NAMES, PUBLISHED_SEGMENTS))


def size_sweeps_published(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Loss as the minimum, average or maximum changes, one at a time, at the published sizes."""
    return loss_of(swept_ratios(spark, sf_dir, NAMES, PUBLISHED_SIZES))


def min_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    return loss_of(swept_ratios(spark, sf_dir, NAMES, MINS))


def avg_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    return loss_of(swept_ratios(spark, sf_dir, NAMES, AVGS))


def max_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    return loss_of(swept_ratios(spark, sf_dir, NAMES, MAXES))


def profile(spark: SparkSession, sf_dir: str, names: tuple[str, ...], config: Config) -> DataFrame:
    """Size, files and exact ratio of each version set, in ascending order of ratio (``rank``)."""
    out = swept_ratios(spark, sf_dir, names, [config]).where("method = 'two_stage'")
    return out.select("dataset", "files", "bytes", "chunks", "unique_chunks", "ratio", F.dense_rank().over(Window.partitionBy(F.lit(1)).orderBy("ratio")).alias("rank"))


def dataset_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    return profile(spark, sf_dir, NAMES, ("S", SCALED, SEGMENT))


def hashed_share(fps: DataFrame, window: int, mins: dict[str, int]) -> DataFrame:
    """Share of bytes that the sequential chunker hashes on these exact chunks, by minimum size (``mins``: config -> minimum)."""
    least = F.element_at(F.create_map(*(x for k, v in mins.items() for x in (F.lit(k), F.lit(v)))), F.col("config")).cast("long")
    first = F.greatest(F.col("start") + F.col("min_size"), F.lit(window))
    end = F.col("start") + F.col("len")
    one = fps.where("method = 'two_stage'").withColumn("min_size", least).select("min_size", "len", F.when(end >= first, end - first + window).otherwise(0).alias("hashed"))
    return one.groupBy("min_size").agg(F.round(F.sum("hashed") / F.sum("len"), 6).alias("hashed_share"))
