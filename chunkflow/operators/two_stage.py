"""The two-stage chunker and its modes."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..schemas import keys_of
from ..spec import ChunkSpec, SegmentSpec
from .baselines import file_parallel, fused, segment_parallel
from .candidates import candidates
from ..sources.byte_ranges import ByteRanges
from .segments import segmentize
from .select import select_cuts

MODES = ("SFMS", "SFSS", "MFMS", "MFSS")


def two_stage(streams: DataFrame, spec: ChunkSpec, seg: SegmentSpec | None = None, kernel: str = "auto", method: str = "sparse", tasks: int | None = None, **select) -> DataFrame:
    """All matching windows in parallel over segments, then the size rule over the sparse matches.

    Where the streams lie in many partitions, the only shuffle moves (stream, position), about 1/avg of the bytes. The segments of one row are in one task unless ``tasks`` deals
    them out, which moves their bytes once (a row can't be read by two tasks; files can: ``two_stage_files``). The chunks equal the sequential ones for any segmentation.

    A stream is a row of its own: ids must not repeat, which is checked in the fold (an error, not a wrong result); a null id names one stream. Empty or null payloads have no chunk."""
    segments = segmentize(streams, seg or SegmentSpec(), spec)
    found = candidates(segments.repartition(tasks) if tasks else segments, spec, kernel)
    return select_cuts(found, streams, spec, method, **select)


def file_segments(spark: SparkSession, path: str, spec: ChunkSpec, seg: SegmentSpec | None = None) -> DataFrame:
    """Segment rows of the files below a path, one input partition per batch of segments, each with its halo."""
    seg = seg or SegmentSpec()
    spark.dataSource.register(ByteRanges)
    return spark.read.format("byte_ranges").option("path", path).option("segmentBytes", seg.bytes).option("batch", seg.batch).option("halo", spec.window - 1).load()


def file_lengths(spark: SparkSession, path: str) -> DataFrame:
    """stream_id (the path) and n_bytes of each file; no bytes are read."""
    spark.dataSource.register(ByteRanges)
    return spark.read.format("byte_ranges").option("path", path).option("body", "false").load().select("stream_id", "n_bytes")


def two_stage_files(spark: SparkSession, path: str, spec: ChunkSpec, seg: SegmentSpec | None = None, kernel: str = "auto", method: str = "parallel", **select) -> DataFrame:
    """The two-stage chunker on files of any size: each task reads its own ranges, so one file is hashed by all cores and none holds it."""
    return select_cuts(candidates(file_segments(spark, path, spec, seg), spec, kernel), file_lengths(spark, path), spec, method, **select)


def chunk(streams: DataFrame, spec: ChunkSpec, mode: str, seg: SegmentSpec | None = None) -> DataFrame:
    """One stream on many cores with (SFMS) or without (SFSS: segments apart) exact chunks; many streams side by side with vector lanes (MFMS) or byte by byte (MFSS)."""
    tasks = streams.sparkSession.sparkContext.defaultParallelism
    if mode == "SFMS":
        return two_stage(streams, spec, seg, tasks=tasks)
    if mode == "SFSS":
        return segment_parallel(streams, spec, seg or SegmentSpec(), "scan", tasks)
    if mode == "MFMS":
        return fused(streams.repartition(*keys_of(streams)), spec)
    if mode == "MFSS":
        return file_parallel(streams, spec)
    raise ValueError(f"unknown mode {mode}")


def choose(streams: DataFrame, spec: ChunkSpec, seg: SegmentSpec | None = None, task_bytes: int = 64 << 20, range_bytes: int = 1 << 28) -> DataFrame:
    """Short streams whole in a task (no shuffle), long ones by segments that are dealt out, their cuts chosen by ranges: no task holds a giant, and no segment row is tiny."""
    long = two_stage(streams.where(F.col("n_bytes") > task_bytes), spec, seg, method="parallel", tasks=streams.sparkSession.sparkContext.defaultParallelism, range_bytes=range_bytes)
    return fused(streams.where(F.col("n_bytes") <= task_bytes), spec).unionByName(long)
