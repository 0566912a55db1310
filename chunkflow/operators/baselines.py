"""Baselines: sequential, segment-parallel, file-parallel, edge-blind, fixed-size and whole-stream chunking."""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..rollhash.kernels import _steps, direct, match_ends
from ..schemas import CHUNK_FIELDS, keys_of, with_keys
from ..spec import ChunkSpec, SegmentSpec
from .candidates import candidates
from .segments import segmentize
from .select import chunk_table, cuts_sparse, select_cuts


def sequential_scan(buf: bytes, spec: ChunkSpec) -> tuple[list[int], int]:
    """Cuts of one stream byte by byte, and the bytes hashed: after a cut, ``min`` bytes are skipped but for the window before the first test."""
    n, w = len(buf), spec.window
    enter, leave, step = _steps(spec)
    enter, leave = [int(x) for x in enter], [int(x) for x in leave]
    cuts, start, hashed = [], 0, 0
    while start < n:
        top = min(start + spec.max, n)
        e = max(start + spec.min, w)
        cut = top
        if e <= top:
            h = direct(buf, e, spec)
            hashed += w
            while True:
                if spec.matches(h):
                    cut = e
                    break
                if e == top:
                    break
                h = step(h, buf[e], buf[e - w], enter, leave)
                e += 1
                hashed += 1
        cuts.append(cut)
        start = cut
    return cuts, hashed


def hashed_of(cuts: list[int], spec: ChunkSpec) -> int:
    """Bytes that the sequential scan hashes for these cuts."""
    start = total = 0
    for c in cuts:
        e = max(start + spec.min, spec.window)
        if c >= e:
            total += c - e + spec.window
        start = c
    return total


def _cuts(buf: bytes, spec: ChunkSpec, kernel: str) -> tuple[list[int], np.ndarray]:
    """(cuts, matching window ends or at least those that are cuts) of one buffer."""
    if kernel == "scan":
        cuts, _ = sequential_scan(buf, spec)
        return cuts, np.array([c for c in cuts if c >= spec.window and spec.matches(direct(buf, c, spec))], np.int64)
    at = match_ends(buf, spec, kernel)
    return cuts_sparse(at, len(buf), spec), at


def _whole(streams: DataFrame, spec: ChunkSpec, kernel: str) -> DataFrame:
    keys = keys_of(streams)

    def mapper(batches):
        for batch in batches:
            body = batch.column("payload")
            for i in range(batch.num_rows):
                buf = (body[i].as_buffer() or pa.py_buffer(b"")).to_pybytes()
                if not buf:
                    continue
                cuts, at = _cuts(buf, spec, kernel)
                yield from chunk_table([batch.column(k)[i].as_py() for k in keys], [batch.schema.field(k) for k in keys], cuts, at, len(buf), spec).to_batches()

    return streams.select(*keys, "payload").mapInArrow(mapper, with_keys(streams, CHUNK_FIELDS))


def sequential(streams: DataFrame, spec: ChunkSpec) -> DataFrame:
    """One stream after the other, byte by byte, skipping ``min``; a task holds whole streams."""
    return _whole(streams, spec, "scan")


def file_parallel(streams: DataFrame, spec: ChunkSpec) -> DataFrame:
    """Many streams side by side, each sequentially: the sequential cuts, one stream per row of work."""
    keys = keys_of(streams)
    return _whole(streams.repartition(*keys), spec, "scan")


def fused(streams: DataFrame, spec: ChunkSpec, kernel: str = "auto") -> DataFrame:
    """Both stages of the two-stage chunker in one narrow pass, for streams that fit a task."""
    return _whole(streams, spec, kernel)


def segment_parallel(streams: DataFrame, spec: ChunkSpec, seg: SegmentSpec, kernel: str = "auto", tasks: int | None = None) -> DataFrame:
    """Each segment as if it were a stream: its end forces a cut and its windows start anew.

    Kernel ``scan`` goes byte by byte and skips ``min`` after each cut, as a thread of the published baseline does; the others hash every window. The chunks are the same.
    ``tasks``: segments are dealt to that many tasks. Null stream ids are a stream of their own; equal ids must not repeat."""
    keys = keys_of(streams)
    pieces = segmentize(streams, SegmentSpec(seg.bytes, 1, "right", seg.count), spec, halo=False)
    pieces = pieces.select(*keys, "seg_start", "n_bytes", "body")
    if tasks:
        pieces = pieces.repartition(tasks)
    named = [*keys, "seg_start", "n_bytes"]
    fields = [T.StructField("seg_start", T.LongType()), T.StructField("n_bytes", T.LongType()), *CHUNK_FIELDS]

    def mapper(batches):
        for batch in batches:
            body = batch.column("body")
            for i in range(batch.num_rows):
                buf = body[i].as_buffer().to_pybytes()
                cuts, at = _cuts(buf, spec, kernel)
                yield from chunk_table([batch.column(k)[i].as_py() for k in named], [batch.schema.field(k) for k in named], cuts, at, len(buf), spec).to_batches()

    found = pieces.mapInArrow(mapper, with_keys(pieces, fields))
    kind = F.when(F.col("cut_kind") != "eof", F.col("cut_kind")).when(F.col("seg_start") + F.col("end") == F.col("n_bytes"), "eof").otherwise("segment")
    # chunks of a segment are numbered from the count of all chunks of the segments before: a window over segments, not over chunks
    per = found.groupBy(*keys, "seg_start").agg(F.array_sort(F.collect_list(F.struct("start", "end", "len", kind.alias("cut_kind")))).alias("chunks"))
    before = Window.partitionBy(*keys).orderBy("seg_start").rowsBetween(Window.unboundedPreceding, -1)
    numbered = per.withColumn("first_", F.coalesce(F.sum(F.size("chunks")).over(before), F.lit(0))).select(*keys, "seg_start", "first_", F.posexplode("chunks").alias("no_", "c"))
    return numbered.select(
        *keys, (F.col("first_") + F.col("no_")).cast("int").alias("chunk_no"), (F.col("seg_start") + F.col("c.start")).alias("start"), (F.col("seg_start") + F.col("c.end")).alias("end"), F.col("c.len").alias("len"), F.col("c.cut_kind").alias("cut_kind")
    )


def regional_loss(streams: DataFrame, spec: ChunkSpec, seg: SegmentSpec) -> DataFrame:
    """Stage 1 without halo, so windows over a segment edge are never tested, and a global stage 2.

    A stand-in for schemes that lose boundaries in some regions; not a published algorithm. Also the ablation of the halo."""
    return select_cuts(candidates(segmentize(streams, SegmentSpec(seg.bytes, 1, "right", seg.count), spec, halo=False), spec), streams, spec)


def fingerprinted(streams: DataFrame, spec: ChunkSpec, kernel: str = "auto") -> DataFrame:
    """Chunks of streams that fit a task with their SHA-1: both stages and the digest in one narrow pass; payloads are never shuffled."""
    keys = keys_of(streams)
    extra = [c for c in streams.columns if c not in (*keys, "payload", "n_bytes")]
    fields = [*(streams.schema[c] for c in extra), *CHUNK_FIELDS, T.StructField("fp", T.StringType())]

    def mapper(batches):
        for batch in batches:
            body = batch.column("payload")
            named = [*keys, *extra]
            for i in range(batch.num_rows):
                buf = (body[i].as_buffer() or pa.py_buffer(b"")).to_pybytes()
                if not buf:
                    continue
                at = match_ends(buf, spec, kernel)
                cuts = cuts_sparse(at, len(buf), spec)
                t = chunk_table([batch.column(k)[i].as_py() for k in named], [batch.schema.field(k) for k in named], cuts, at, len(buf), spec)
                fps = [hashlib.sha1(buf[a:b]).hexdigest() for a, b in zip([0, *cuts[:-1]], cuts)]
                yield from t.append_column("fp", pa.array(fps, pa.string())).to_batches()

    return streams.select(*keys, *extra, "payload").mapInArrow(mapper, with_keys(streams, fields))


def fixed_size_fingerprints(streams: DataFrame, size: int) -> DataFrame:
    """Fixed-size chunks with their SHA-1, in SQL functions alone and without a join: the slice is taken where the payload is."""
    rest = [c for c in streams.columns if c not in ("payload", "n_bytes")]
    at = streams.where("n_bytes > 0").select(*rest, "n_bytes", "payload", F.posexplode(F.sequence(F.lit(0).cast("long"), F.col("n_bytes") - 1, F.lit(size).cast("long"))).alias("chunk_no", "start"))
    end = F.least(F.col("start") + size, F.col("n_bytes"))
    return at.select(*rest, F.col("chunk_no").cast("int").alias("chunk_no"), "start", end.alias("end"), (end - F.col("start")).alias("len"), F.sha1(F.substring("payload", (F.col("start") + 1).cast("int"), F.lit(size))).alias("fp"))


def fixed_size(streams: DataFrame, size: int) -> DataFrame:
    """Chunks of equal size, in SQL functions alone."""
    keys = keys_of(streams)
    at = streams.where("n_bytes > 0").select(*keys, "n_bytes", F.posexplode(F.sequence(F.lit(0).cast("long"), F.col("n_bytes") - 1, F.lit(size).cast("long"))).alias("chunk_no", "start"))
    end = F.least(F.col("start") + size, F.col("n_bytes"))
    return at.select(*keys, F.col("chunk_no").cast("int").alias("chunk_no"), "start", end.alias("end"), (end - F.col("start")).alias("len"), F.when(end - F.col("start") == size, "max").otherwise("eof").alias("cut_kind"))


def whole_stream(streams: DataFrame) -> DataFrame:
    """One chunk per stream."""
    keys = keys_of(streams)
    return streams.where("n_bytes > 0").select(*keys, F.lit(0).cast("int").alias("chunk_no"), F.lit(0).cast("long").alias("start"), F.col("n_bytes").alias("end"), F.col("n_bytes").alias("len"), F.lit("eof").alias("cut_kind"))


def sequential_sql(spark: SparkSession, cands: DataFrame, streams: DataFrame, spec: ChunkSpec) -> DataFrame:
    """The sequential rule as a recursive query over (stream, candidates); as deep as the longest stream has chunks, so for small inputs."""
    keys = keys_of(streams)
    lists = streams.where("n_bytes > 0").select(*keys, "n_bytes").join(cands.groupBy(*keys).agg(F.array_sort(F.collect_list("pos")).alias("cands")), keys, "left")
    view = f"sequential_lists_{abs(hash((spec, id(lists)))) % 10**9}"
    lists.select(F.struct(*keys).alias("k"), "n_bytes", F.coalesce("cands", F.array().cast("array<bigint>")).alias("cands")).createOrReplaceTempView(view)
    sql = f"""
      WITH RECURSIVE walk(k, n_bytes, cands, no, start, cut) AS (
        SELECT k, n_bytes, cands, -1, CAST(0 AS BIGINT), CAST(0 AS BIGINT) FROM {view}
        UNION ALL
        SELECT k, n_bytes, cands, no + 1, cut,
               coalesce(try_element_at(filter(cands, x -> x >= cut + {spec.min} AND x <= least(cut + {spec.max}, n_bytes)), 1), least(cut + {spec.max}, n_bytes))
        FROM walk WHERE cut < n_bytes)
      SELECT k.*, no AS chunk_no, start, cut AS end, cut - start AS len FROM walk WHERE no >= 0"""
    return spark.sql(sql)


def capabilities() -> list[tuple]:
    """Approach, keeps the sequential chunks, uses many cores for one stream, uses vector lanes, uses a GPU (not applicable here)."""
    return [("sequential", True, False, False, "n/a"), ("file_parallel", True, False, False, "n/a"), ("segment_parallel", False, True, False, "n/a"), ("regional_loss", False, True, True, "n/a"), ("two_stage", True, True, True, "n/a")]

