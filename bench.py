"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

Seconds are of a second run into the no-op sink (the first compiles and loads), but for the long queries in ``ONCE``. ``chunking`` holds boundary finding alone, on one core and in memory, with the published
sizes: medians of MB/s after a warm-up, the sweep of the minimum, the ablations of gathered lookups, word size and batch, and the share of stage 2. ``scaling`` holds one
stream (its segments dealt to tasks) and many streams on 1, 2, 4, .. cores, with lanes and byte by byte; speedups are over the byte-wise chunker on one core.
"""

from __future__ import annotations

import json
import os
import statistics
import sys
import time
import warnings

os.environ.setdefault("OMP_NUM_THREADS", "1")
warnings.simplefilter("ignore")
SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")

HEADLINES = [
    "two_stage_cuts", "many_streams_fused_cuts", "sequential_cuts", "segment_parallel_cuts", "content_defined_ratio_by_lang", "dedup_ratio_by_source", "first_owner", "restore_check", "new_bytes_by_generation", "ratio_loss", "core_allocation",
]
#: Long enough that a first run would only double the time.
ONCE = {"sequential_cuts", "segment_parallel_cuts", "content_defined_ratio_by_lang", "restore_check", "ratio_loss"}
MINS = (256, 512, 1024, 2048, 4096, 8192)
#: Bytes of one stream and of all streams together in ``scaling``; the byte-wise forms run on ``SLOW_MB`` of them, as they are slower by an order.
LANE_MB, SLOW_MB = int(os.environ.get("BENCH_LANE_MB", "64")), int(os.environ.get("BENCH_SLOW_MB", "4"))


def text_of(sf_dir: str) -> bytes:
    """Line items, orders and documents as text, all rows."""
    import pyarrow.parquet as pq

    parts = []
    for name in ("orders", "lineitem", "documents"):
        table = pq.read_table(f"{sf_dir}/{name}.parquet")
        columns = [c.cast("string").fill_null("").to_pylist() if str(c.type) != "string" else c.fill_null("").to_pylist() for c in table.columns]
        parts.append("\n".join(map("|".join, zip(*columns))))
    return "\n".join(parts).encode()


def median_of(f, times: int = 3) -> float:
    f()
    seconds = []
    for _ in range(times):
        began = time.perf_counter()
        f()
        seconds.append(time.perf_counter() - began)
    return statistics.median(seconds)


def chunking(text: bytes) -> dict:
    """One core, one buffer in memory."""
    from chunkflow.operators.baselines import hashed_of, sequential_scan
    from chunkflow.operators.bitmap import pack_bits, scan_bits
    from chunkflow.operators.select import cuts_sparse
    from chunkflow.rollhash.kernels import match_ends
    from chunkflow.spec import PUBLISHED

    buf, small = text[: 8 << 20], text[: 1 << 20]
    n, mb = len(buf), lambda size, seconds: round(size / seconds / 1e6, 2)
    out: dict = {"bytes": n, "text_bytes": len(text), "spec": "2048/16384/65536, window 256"}
    stage1 = median_of(lambda: match_ends(buf, PUBLISHED, "lanes"))
    at = match_ends(buf, PUBLISHED)
    out["min_sweep"] = {}
    for m in MINS:
        spec = PUBLISHED.with_(min=m)
        began = time.perf_counter()
        scanned = sequential_scan(small, spec)[0]  # a Python loop over every byte: nothing to warm up
        alone = time.perf_counter() - began
        two = median_of(lambda: cuts_sparse(match_ends(buf, spec, "lanes"), n, spec))  # noqa: B023
        cuts = cuts_sparse(at, n, spec)
        assert cuts_sparse(match_ends(small, spec), len(small), spec) == scanned
        out["min_sweep"][str(m)] = {"sequential_mb_s": mb(len(small), alone), "two_stage_mb_s": mb(n, two), "speedup": round(mb(n, two) / mb(len(small), alone), 2), "hashed_share": round(hashed_of(cuts, spec) / n, 4)}
    for kernel in ("lanes", "doubling"):
        out[f"{kernel}_mb_s"] = mb(n, median_of(lambda: match_ends(buf, PUBLISHED, kernel)))  # noqa: B023
    tiny = text[: 1 << 18]
    out["gather"] = {}
    for lanes in (16, 64):
        gathered, serial = (median_of(lambda: match_ends(tiny, PUBLISHED, k, lanes), 1) for k in ("lanes", "lanes_serial"))  # noqa: B023
        out["gather"][str(lanes)] = {"mb_s": mb(len(tiny), gathered), "serial_mb_s": mb(len(tiny), serial), "time_saved": round(1 - gathered / serial, 3)}
    bits = pack_bits(at, n)
    assert cuts_sparse(at, n, PUBLISHED) == scan_bits(bits, n, PUBLISHED)[0]
    scans = {w: (median_of(lambda: scan_bits(bits, n, PUBLISHED, w), 1), sum(scan_bits(bits, n, PUBLISHED, w)[1].values())) for w in (1, 8, 32, 64, 512)}  # noqa: B023
    out["stage2"] = {str(w): {"seconds": round(s, 5), "tests": t, "gain": round(scans[1][0] / s, 1)} for w, (s, t) in scans.items()}
    out["stage2_share_bits"] = round(scans[512][0] / (scans[512][0] + stage1), 4)
    positions = median_of(lambda: cuts_sparse(at, n, PUBLISHED))
    out["stage2_share_positions"] = round(positions / (positions + stage1), 5)
    # segments that share a halo: the same bytes in rows of batch x 128 KiB, each with window - 1 more
    out["batch_mb_s"] = {}
    for batch in (1, 2, 4, 8, 16):
        step = batch << 17
        rows = [buf[a : a + step + PUBLISHED.window - 1] for a in range(0, n, step)]
        out["batch_mb_s"][str(batch)] = mb(n, median_of(lambda: [match_ends(r, PUBLISHED) for r in rows]))  # noqa: B023
    return out


def session(cpus: int):
    from pyspark.sql import SparkSession

    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", str(cpus)).config("spark.driver.memory", "8g").config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def scaling(text: bytes, most: int) -> dict:
    """MB/s by mode and cores, input written before the clock starts. One stream: a file read by ranges. Many: 64 files of equal size, each in one task."""
    import shutil
    import tempfile

    from chunkflow.arrow import byte_buffer
    from chunkflow.operators.baselines import fused, segment_parallel, sequential
    from chunkflow.operators.metrics import efficiency, imbalance, timed
    from chunkflow.operators.two_stage import file_segments, two_stage_files
    from chunkflow.sources.streams import read_files
    from chunkflow.spec import PUBLISHED, SegmentSpec

    folder = tempfile.mkdtemp(prefix="chunkflow-bench-")
    seg = SegmentSpec(1 << 20, 4)
    rates: dict = {}
    sizes = {"large": LANE_MB << 20, "slow": SLOW_MB << 20}
    try:
        for kind, size in sizes.items():
            body = text * (size // len(text) + 1)
            os.makedirs(f"{folder}/{kind}-one")
            os.makedirs(f"{folder}/{kind}-many")
            with open(f"{folder}/{kind}-one/stream", "wb") as f:
                f.write(body[:size])
            for k in range(64):
                with open(f"{folder}/{kind}-many/{k:02}", "wb") as f:
                    f.write(body[k * size // 64 : (k + 1) * size // 64])
        cores = [n for n in (1, 2, 4, 8) if n <= most]
        for n in cores:
            spark = session(n)

            def rows(kind: str):
                return read_files(spark, f"{folder}/{kind}")  # noqa: B023

            forms = {
                "SFMS": ("large", lambda: two_stage_files(spark, f"{folder}/large-one", PUBLISHED, seg)),  # noqa: B023
                "SFSS": ("slow", lambda: segment_parallel(rows("slow-one"), PUBLISHED, SegmentSpec(1 << 20, 1), "scan", 4 * n)),  # noqa: B023
                "MFMS": ("large", lambda: fused(rows("large-many"), PUBLISHED)),  # noqa: B023
                "MFSS": ("slow", lambda: sequential(rows("slow-many"), PUBLISHED)),  # noqa: B023
            }
            timed(fused(rows("slow-many"), PUBLISHED))
            for mode, (kind, form) in forms.items():
                rates.setdefault(mode, {})[str(n)] = round(sizes[kind] / min(timed(form()) for _ in range(1)) / 1e6, 2)
            if n == cores[-1]:

                def clock(batches):
                    import pyarrow as pa

                    from chunkflow.rollhash.kernels import match_ends

                    for batch in batches:
                        began = time.perf_counter()
                        raw, _ = byte_buffer(batch.column("body"))
                        match_ends(raw.tobytes(), PUBLISHED)
                        yield pa.RecordBatch.from_arrays([pa.array([time.perf_counter() - began])], ["s"])

                tasks = file_segments(spark, f"{folder}/large-one", PUBLISHED, seg).select("body").mapInArrow(clock, "s double").collect()
                rates["stage1_imbalance"] = round(imbalance([r.s for r in tasks]), 2)
            spark.stop()
            print(n, json.dumps(rates), file=sys.stderr, flush=True)
        base = rates["MFSS"]["1"]
        rates["speedup"] = {m: {k: round(v / base, 2) for k, v in rates[m].items()} for m in ("SFSS", "SFMS", "MFSS", "MFMS")}
        rates["own_scaling"] = {m: {k: round(v / rates[m]["1"], 2) for k, v in rates[m].items()} for m in ("SFSS", "SFMS", "MFSS", "MFMS")}
        rates["efficiency"] = {m: round(efficiency(rates["own_scaling"][m][str(cores[-1])], cores[-1]), 2) for m in rates["own_scaling"]}
        rates["mb"] = {k: v >> 20 for k, v in sizes.items()}
    finally:
        shutil.rmtree(folder, ignore_errors=True)
    return rates


def main() -> None:
    sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))
    from chunkflow.operators.metrics import timed
    from chunkflow.plans.registry import QUERIES

    text = text_of(SF_DIR)
    alone = chunking(text)
    print(json.dumps(alone), file=sys.stderr, flush=True)
    spark = session(int(CPUS))
    seconds = {}
    for name in HEADLINES:
        if name not in ONCE:
            timed(QUERIES[name](spark, SF_DIR))
        seconds[name] = round(timed(QUERIES[name](spark, SF_DIR)), 3)
    spark.stop()
    print(json.dumps(seconds), file=sys.stderr, flush=True)
    cores = scaling(text, int(CPUS))
    print(json.dumps({"metric": "headline_seconds", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": os.path.basename(SF_DIR.rstrip("/")), "cpus": int(CPUS), "chunking": alone, "scaling": cores}))


if __name__ == "__main__":
    main()
