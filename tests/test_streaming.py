import datetime
import random

import pytest
from pyspark.sql import functions as F

from chunkflow.operators.baselines import fingerprinted
from chunkflow.spec import ChunkSpec
from chunkflow.streaming import ingest as I
from chunkflow.streaming.chunker import chunk_stream

SPEC = ChunkSpec(16, 32, 128, window=8)
PIECES = "stream_id string, seq long, piece binary, last boolean"


@pytest.fixture(scope="module")
def data():
    r = random.Random(3)
    return {f"s{i}": r.randbytes(n) for i, n in enumerate((0, 5, 900, 3000))}


def pieces_of(data, seed):
    r, out = random.Random(seed), []
    for k, v in data.items():
        at, seq = 0, 0
        while True:
            n = r.randint(1, 400)
            out.append((k, seq, bytearray(v[at : at + n]), at + n >= len(v)))
            at, seq = at + n, seq + 1
            if at >= len(v):
                break
    r.shuffle(out)
    return out


def test_pieces_out_of_order_in_micro_batches_equal_whole_streams(spark, data, tmp_path):
    rows = pieces_of(data, 1)
    for i in range(0, len(rows), 6):
        spark.createDataFrame(rows[i : i + 6], PIECES).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(PIECES).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    q = chunk_stream(stream, SPEC).writeStream.format("parquet").option("path", str(tmp_path / "out")).option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
    q.awaitTermination(120)
    assert q.exception() is None
    whole = spark.createDataFrame([(k, len(v), bytearray(v)) for k, v in data.items()], "stream_id string, n_bytes long, payload binary")
    cols = ["stream_id", "chunk_no", "start", "end", "len", "cut_kind", "fp"]
    want = sorted(map(tuple, fingerprinted(whole, SPEC).select(cols).collect()))
    assert sorted(map(tuple, spark.read.parquet(str(tmp_path / "out")).select(cols).collect())) == want
    assert sorted(map(tuple, chunk_stream(spark.createDataFrame(rows, PIECES), SPEC).select(cols).collect())) == want


def test_replay_restart_and_idle_streams(spark, data, tmp_path):
    """A closed stream that is replayed emits nothing; a query restarted from its checkpoint goes on; an open stream is closed by the timer, and a late start after that is late."""
    shape = PIECES + ", ts timestamp"
    rows = sorted(pieces_of({k: data[k] for k in ("s2", "s3")}, 2), key=lambda r: (r[0], r[1]))
    at = lambda minute: datetime.datetime(2024, 1, 1, 0, minute)
    batches = [[(*r, at(0)) for r in rows], [(*r, at(1)) for r in rows], [("open", 0, bytearray(b"x" * 40), False, at(2))], [("tick", 0, bytearray(b"y"), True, at(30))], [("tick2", 0, bytearray(b"y"), True, at(31))]]
    files, out = tmp_path / "in", []

    def run():
        stream = spark.readStream.schema(shape).option("maxFilesPerTrigger", 1).parquet(str(files))
        q = chunk_stream(stream, SPEC, "ts", "1 minute", "5 minutes").writeStream.format("parquet").option("path", str(tmp_path / "out")).option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
        q.awaitTermination(120)
        assert q.exception() is None
        return sorted((r.stream_id, r.start, r.end) for r in spark.read.parquet(str(tmp_path / "out")).collect())

    for b in batches:  # the query is stopped and started again for each
        spark.createDataFrame(b, shape).coalesce(1).write.mode("append").parquet(str(files))
        out.append(run())
    assert out[0] == out[1] and len(out[0]) == len(set(out[0])) > 20
    assert [r for r in out[-1] if r[0] == "open"] == [("open", 0, 40)] and not [r for r in out[2] if r[0] == "open"]


def test_late_pieces_are_dropped_by_the_windows(spark, tmp_path):
    for k, stamp in enumerate(("2024-01-01 10:00:00", "2024-01-01 12:00:00", "2024-01-01 10:01:00", "2024-01-01 15:00:00")):
        spark.sql(f"SELECT timestamp'{stamp}' AS ts, 1L AS n").coalesce(1).write.mode("append").parquet(str(tmp_path / "e"))
        s = spark.readStream.schema("ts timestamp, n long").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "e")).withWatermark("ts", "10 minutes")
        q = I.tumbling(s, "ts", "1 hour", F.col("n")).writeStream.outputMode("append").format("parquet").option("path", str(tmp_path / "o")).option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
        q.awaitTermination(60)
    got = {r.start.hour: r.bytes for r in spark.read.parquet(str(tmp_path / "o")).collect()}
    assert got[10] == 1 and got[12] == 1  # the piece of 10:01 came after the watermark had passed its window


def test_stage_one_on_a_stream_equals_the_batch(spark, data, tmp_path):
    from chunkflow.operators.candidates import candidates
    from chunkflow.operators.segments import segmentize
    from chunkflow.spec import SegmentSpec

    whole = spark.createDataFrame([(k, len(v), bytearray(v)) for k, v in data.items()], "stream_id string, n_bytes long, payload binary")
    segments = segmentize(whole, SegmentSpec(200, 1), SPEC)
    segments.write.parquet(str(tmp_path / "seg"))
    s = spark.readStream.schema(segments.schema).parquet(str(tmp_path / "seg"))
    q = I.stage1_stream(s, SPEC).writeStream.format("memory").queryName("stage_one").trigger(availableNow=True).start()
    q.awaitTermination(60)
    assert sorted(map(tuple, spark.table("stage_one").collect())) == sorted(map(tuple, candidates(segments, SPEC).collect()))


def test_store_ingestion_is_idempotent(spark, tmp_path):
    write = I.ingest_batch(str(tmp_path / "store"))
    a = spark.createDataFrame([("x", bytearray(b"1")), ("y", bytearray(b"2")), ("x", bytearray(b"1"))], "fp string, data binary")
    b = spark.createDataFrame([("y", bytearray(b"2")), ("z", bytearray(b"3"))], "fp string, data binary")
    for batch, k in ((a, 0), (b, 1), (b, 1), (a, 0)):
        write(batch, k)
    assert sorted(r.fp for r in spark.read.parquet(str(tmp_path / "store")).collect()) == ["x", "y", "z"]


def test_watermarked_dedup_and_joins(spark, tmp_path):
    spark.sql("SELECT 'a' AS fp, timestamp'2024-01-01 00:00:00' AS ts UNION ALL SELECT 'a', timestamp'2024-01-01 00:01:00' UNION ALL SELECT 'b', timestamp'2024-01-01 00:02:00'").write.parquet(str(tmp_path / "e"))
    s = spark.readStream.schema("fp string, ts timestamp").parquet(str(tmp_path / "e"))
    q = I.dedup_within(s, "ts", "10 minutes").writeStream.format("memory").queryName("dedup_out").trigger(availableNow=True).start()
    q.awaitTermination(60)
    assert sorted(r.fp for r in spark.table("dedup_out").collect()) == ["a", "b"]
    jobs = spark.createDataFrame([("a", 7)], "fp string, weight int")
    q = I.with_jobs(s, jobs, "fp").writeStream.format("memory").queryName("joined_out").trigger(availableNow=True).start()
    q.awaitTermination(60)
    assert spark.table("joined_out").count() == 2
    ends = spark.readStream.schema("fp string, ts timestamp").parquet(str(tmp_path / "e"))
    q = I.job_spans(s, ends, "fp", "5 minutes", "10 minutes").writeStream.format("memory").queryName("span_out").trigger(availableNow=True).start()
    q.awaitTermination(60)
    assert spark.table("span_out").count() == 4  # a meets itself three times in order, b once


def test_windows_in_batch(spark):
    e = spark.sql("SELECT timestamp'2024-01-01 10:00:00' AS ts, 'u' AS k, 3L AS n UNION ALL SELECT timestamp'2024-01-01 10:20:00', 'u', 4L UNION ALL SELECT timestamp'2024-01-02 10:00:00', 'u', 5L")
    assert sorted(r.bytes for r in I.tumbling(e, "ts", "1 day", F.col("n")).collect()) == [5, 7]
    assert sorted(r.bytes for r in I.session(e, "ts", "30 minutes", "k", F.col("n")).collect()) == [5, 7]
    assert I.sliding(e, "ts", "2 days", "1 day", F.col("n")).count() == 3
