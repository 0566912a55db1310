"""Stage 2: the size rule over sparse candidates."""

from __future__ import annotations

from bisect import bisect_left
from itertools import islice

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.expressions import select_cuts_expr
from ..schemas import CHUNK_FIELDS, keys_of, with_keys
from ..spec import ChunkSpec
from .bitmap import pack_bits, scan_bits

METHODS = ("sparse", "bits", "catalyst", "parallel")


def cuts_sparse(cands: np.ndarray | list[int], n: int, spec: ChunkSpec, start: int = 0) -> list[int]:
    """Skip ``min``, take the first candidate up to ``max``, else cut at ``max``; the stream's end closes the last chunk."""
    at = cands.tolist() if isinstance(cands, np.ndarray) else list(cands)
    cuts, i = [], 0
    while start < n:
        i = bisect_left(at, start + spec.min, i)
        top = min(start + spec.max, n)
        start = at[i] if i < len(at) and at[i] <= top else top
        cuts.append(start)
    return cuts


def _chunk_columns(cuts: list[int], cands: np.ndarray, n: int, spec: ChunkSpec) -> list[pa.Array]:
    ends = np.array(cuts, np.int64)
    starts = np.r_[np.int64(0), ends[:-1]] if len(ends) else ends
    size = ends - starts
    hashed = np.isin(ends, cands) & (size >= spec.min)
    kind = np.where(hashed, "hash", np.where(size == spec.max, "max", "eof"))
    return [pa.array(np.arange(len(ends), dtype=np.int32)), pa.array(starts), pa.array(ends), pa.array(size), pa.array(kind.tolist(), pa.string())]


def chunk_table(group_keys: list, key_fields, cuts: list[int], cands: np.ndarray, n: int, spec: ChunkSpec) -> pa.Table:
    cols = _chunk_columns(cuts, cands, n, spec)
    keys = [pa.array([v] * len(cuts), f.type) for v, f in zip(group_keys, key_fields)]
    return pa.Table.from_arrays([*keys, *cols], [*(f.name for f in key_fields), *(f.name for f in CHUNK_FIELDS)])


def with_lengths(cands: DataFrame, streams: DataFrame) -> DataFrame:
    """Candidates and, once per stream, a row with its length: a stream without candidates is not lost, and no join is needed."""
    keys = keys_of(streams)
    return cands.select(*keys, "pos", F.lit(None).cast("long").alias("n_bytes")).unionByName(streams.where("n_bytes > 0").select(*keys, F.lit(None).cast("long").alias("pos"), "n_bytes"))


def _length(group: pa.Table) -> int:
    lengths = group.column("n_bytes").drop_null()
    if len(lengths) != 1:
        raise ValueError(f"{len(lengths)} streams share one id; give each its own")
    return lengths[0].as_py()


def select_cuts(cands: DataFrame, streams: DataFrame, spec: ChunkSpec, method: str = "sparse", word: int = 512, range_bytes: int = 1 << 30) -> DataFrame:
    """keys, chunk_no, start, end, len, cut_kind of every stream. ``streams`` gives the lengths; empty streams have no chunk."""
    keys = keys_of(streams)
    if method == "catalyst":
        return _native(cands, streams, spec)
    if method == "parallel":
        return _by_ranges(cands, streams, spec, range_bytes)
    if method not in METHODS:
        raise ValueError(f"unknown method {method}")

    def fold(group: pa.Table) -> pa.Table:
        pos = np.sort(group.column("pos").drop_null().to_numpy()).astype(np.int64)
        n = _length(group)
        cuts = scan_bits(pack_bits(pos, n), n, spec, word)[0] if method == "bits" else cuts_sparse(pos, n, spec)
        return chunk_table([group.column(k)[0].as_py() for k in keys], [group.schema.field(k) for k in keys], cuts, pos, n, spec)

    return with_lengths(cands, streams).groupBy(*keys).applyInArrow(fold, with_keys(streams, CHUNK_FIELDS))


def _native(cands: DataFrame, streams: DataFrame, spec: ChunkSpec) -> DataFrame:
    """The fold in built-in functions; for short streams, as the list of cuts is copied at each step."""
    keys = keys_of(streams)
    lists = with_lengths(cands, streams).groupBy(*keys).agg(F.array_sort(F.collect_list("pos")).alias("cands"), F.max("n_bytes").alias("n"))
    cuts = lists.withColumn("cuts", select_cuts_expr("cands", "n", spec.min, spec.max))
    out = cuts.select(*keys, "cands", F.posexplode("cuts").alias("chunk_no", "end"), "cuts")
    start = F.when(F.col("chunk_no") == 0, F.lit(0).cast("long")).otherwise(F.expr("cuts[chunk_no - 1]"))
    out = out.withColumn("start", start).withColumn("len", F.col("end") - F.col("start"))
    kind = F.when(F.array_contains("cands", F.col("end")) & (F.col("len") >= spec.min), "hash").when(F.col("len") == spec.max, "max").otherwise("eof")
    return out.select(*keys, F.col("chunk_no").cast("int").alias("chunk_no"), "start", "end", "len", kind.alias("cut_kind"))


# --- one huge stream: ranges of candidates folded side by side -------------------------------------------------------------------------------------------


def entry_map(cands: list[int], spec: ChunkSpec) -> list[tuple[int, int, int, int, int]]:
    """What a range does to the last cut p before it: (low, high, first, exit, cuts) over residues p mod max: the first candidate that is cut, the last one, and the
    cuts after the first up to the last. Residues in no row pass unchanged.

    A candidate x is refused exactly by the ``min`` - 1 residues just below it, so a few candidates settle all."""
    open_, out, exits = [(0, spec.max - 1)], [], {}
    for i, x in enumerate(cands):
        if not open_:
            break
        refused = _circle(x - spec.min + 1, x - 1, spec.max) if spec.min > 1 else []
        taken, left = _split(open_, refused)
        if taken:
            if x not in exits:
                _walk(cands, i, spec, exits)
            out += [(lo, hi, x, *exits[x]) for lo, hi in taken]
        open_ = left
    return out


def _walk(cands: list[int], i: int, spec: ChunkSpec, known: dict[int, tuple[int, int]]) -> None:
    """The last cut, and the cuts up to it, from the cut at candidate i; a walk ends where one before it has been."""
    p, cuts, path, rest = cands[i], 0, [(cands[i], 0)], 0
    for x in islice(cands, i + 1, None):
        if (x - p - 1) % spec.max + 1 >= spec.min:
            cuts += (x - p - 1) // spec.max + 1
            p = x
            if x in known:
                p, rest = known[x]
                break
            path.append((x, cuts))
    for x, c in path:
        known[x] = p, cuts + rest - c


def _circle(lo: int, hi: int, m: int) -> list[tuple[int, int]]:
    if hi - lo + 1 >= m:
        return [(0, m - 1)]
    lo, hi = lo % m, hi % m
    return [(lo, hi)] if lo <= hi else [(0, hi), (lo, m - 1)]


def _split(open_: list[tuple[int, int]], refused: list[tuple[int, int]]) -> tuple[list, list]:
    """(parts outside refused, parts inside)."""
    outside, inside = [], []
    for lo, hi in open_:
        at = lo
        for a, b in sorted(refused):
            a, b = max(a, lo), min(b, hi)
            if a > b:
                continue
            if at < a:
                outside.append((at, a - 1))
            inside.append((a, b))
            at = b + 1
        if at <= hi:
            outside.append((at, hi))
    return outside, inside


def _by_ranges(cands: DataFrame, streams: DataFrame, spec: ChunkSpec, range_bytes: int) -> DataFrame:
    """Maps of all ranges side by side, a fold over one small row per range, then the chunks of all ranges side by side.

    The fold hands each range the last cut before it and the number of chunks so far, so no task ever sees all cuts of a stream."""
    keys = keys_of(streams)
    both = with_lengths(cands, streams)
    part = both.withColumn("range", F.coalesce(F.floor((F.col("pos") - 1) / range_bytes), F.floor((F.col("n_bytes") - 1) / range_bytes)).cast("long"))
    names = ["lo", "hi", "first", "exit", "cuts"]
    steps = T.ArrayType(T.LongType())
    map_fields = [T.StructField("range", T.LongType()), T.StructField("streams", T.LongType()), *(T.StructField(c, steps) for c in names)]

    def of_range(group: pa.Table) -> pa.Table:
        found = entry_map(np.sort(group.column("pos").drop_null().to_numpy()).tolist(), spec)
        arrays = [group.column(k).slice(0, 1) for k in [*keys, "range"]]
        streams_here = pa.array([len(group.column("n_bytes").drop_null())], pa.int64())
        return pa.Table.from_arrays([*arrays, streams_here, *(pa.array([[int(x[j]) for x in found]], pa.list_(pa.int64())) for j in range(len(names)))], [*keys, "range", "streams", *names])

    def fold(group: pa.Table) -> pa.Table:
        if sum(group.column("streams").to_pylist()) != 1:
            raise ValueError("streams share one id; give each its own")
        order = np.argsort(group.column("range").to_numpy())
        p, no, entries, numbers = 0, 0, [], []
        columns = [group.column(c).to_pylist() for c in names]
        for i in order:
            entries.append(p)
            numbers.append(no)
            r = p % spec.max
            for lo, hi, first, last, cuts in zip(*(c[i] for c in columns)):
                if lo <= r <= hi:
                    no += (first - p - 1) // spec.max + 1 + cuts
                    p = last
                    break
        return pa.Table.from_arrays([*(group.column(k).take(pa.array(order)) for k in [*keys, "range"]), pa.array(entries, pa.int64()), pa.array(numbers, pa.int64())], [*keys, "range", "entry", "no"])

    maps = part.groupBy(*keys, "range").applyInArrow(of_range, with_keys(streams, map_fields))
    entries = maps.groupBy(*keys).applyInArrow(fold, with_keys(streams, [T.StructField("range", T.LongType()), T.StructField("entry", T.LongType()), T.StructField("no", T.LongType())]))

    def cut(left: pa.Table, right: pa.Table) -> pa.Table:
        pos = np.sort(left.column("pos").drop_null().to_numpy()).tolist()
        entry = p = right.column("entry")[0].as_py()
        ends, hashed = [], []
        last = left.column("n_bytes").drop_null()
        for x in pos:
            if (x - p - 1) % spec.max + 1 >= spec.min:
                forced = list(range(p + spec.max, x, spec.max))
                ends += [*forced, x]
                hashed += [False] * len(forced) + [True]
                p = x
        if len(last) and last[0].as_py() > p:
            tail = [*range(p + spec.max, last[0].as_py(), spec.max), last[0].as_py()]
            ends += tail
            hashed += [False] * len(tail)
        ends, hashed = np.array(ends, np.int64), np.array(hashed, bool)
        starts = np.r_[entry, ends[:-1]].astype(np.int64) if len(ends) else ends
        size = ends - starts
        kind = np.where(hashed & (size >= spec.min), "hash", np.where(size == spec.max, "max", "eof"))
        numbers = np.arange(len(ends)) + right.column("no")[0].as_py()
        key_cols = [pa.array([left.column(k)[0].as_py()] * len(ends), left.schema.field(k).type) for k in keys]
        return pa.Table.from_arrays([*key_cols, pa.array(numbers, pa.int32()), pa.array(starts), pa.array(ends), pa.array(size), pa.array(kind.tolist(), pa.string())], [*keys, *(f.name for f in CHUNK_FIELDS)])

    return part.groupBy(*keys, "range").cogroup(entries.groupBy(*keys, "range")).applyInArrow(cut, with_keys(streams, CHUNK_FIELDS))
