"""Chunking of streams that arrive in pieces: (stream_id, seq, piece, last) -> chunks, equal to those of the whole stream.

State per stream: offset of the last cut, the window's history before it, the open chunk's bytes (never over ``max``), and pieces that came out of order. After the close a
mark without bytes stays, so that a replayed piece is no new stream; with a watermark it goes, like a stream that was never closed, when event time has passed its last piece by
``idle``. Parked bytes beyond ``most_parked`` are an error, not a loss. Null ids are one stream; a null sequence number or piece counts as 0 or empty.
"""

from __future__ import annotations

import hashlib
import pickle

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from ..rollhash.kernels import match_ends
from ..schemas import CHUNK_FIELDS
from ..spec import ChunkSpec

OUT = T.StructType([T.StructField("stream_id", T.StringType()), *CHUNK_FIELDS, T.StructField("fp", T.StringType())])
STATE = T.StructType(
    [
        T.StructField("start", T.LongType()), T.StructField("chunk_no", T.IntegerType()), T.StructField("history", T.BinaryType()), T.StructField("open", T.BinaryType()),
        T.StructField("next_seq", T.LongType()), T.StructField("parked", T.BinaryType()), T.StructField("ended", T.BooleanType()),
    ]
)


def advance(start: int, history: bytes, open_: bytes, ended: bool, spec: ChunkSpec) -> tuple[list[tuple[int, int, str, str]], int, bytes, bytes]:
    """Chunks that are settled by the bytes at hand: (start, end, kind, digest); then the new start, history and open bytes."""
    buf = history + open_
    base = start - len(history)
    at = match_ends(buf, spec) + base
    n, out = start + len(open_), []
    while start < n:
        lo, hi = np.searchsorted(at, [start + spec.min, start + spec.max + 1])
        if lo < hi and at[lo] <= n:
            end, kind = int(at[lo]), "hash"
        elif start + spec.max <= n:
            end, kind = start + spec.max, "max"
        elif ended:
            end, kind = n, "eof"
        else:
            break
        out.append((start, end, kind, hashlib.sha1(buf[start - base : end - base]).hexdigest()))
        start = end
    cut = start - base
    return out, start, buf[max(0, cut - spec.window + 1) : cut], buf[cut:]


def chunk_stream(pieces: DataFrame, spec: ChunkSpec, ts: str | None = None, delay: str = "10 minutes", idle: str = "1 day", most_parked: int = 256 << 20) -> DataFrame:
    """Chunks of a streaming DataFrame of pieces; a stream is closed by its piece with ``last``. With ``ts`` (an event-time column) state is dropped ``idle`` after the last piece;
    a stream that is still open then is closed there: its open bytes become the last chunk. A batch DataFrame takes the same steps, each stream's pieces at once."""
    timed = ts is not None and pieces.isStreaming
    idle_ms = int(pd.Timedelta(idle).total_seconds() * 1000)

    def step(key, frames, state):
        start, no, history, open_, nxt, parked, ended = state.get if state.exists else (0, 0, b"", b"", 0, None, False)
        waiting = pickle.loads(parked) if parked else {}
        if getattr(state, "hasTimedOut", False):
            if not ended and open_:
                done, *_ = advance(start, bytes(history), bytes(open_), True, spec)
                yield pd.DataFrame([(key[0], no + i, a, b, b - a, kind, fp) for i, (a, b, kind, fp) in enumerate(done)], columns=OUT.names)
            state.remove()
            return
        if ended:  # closed: whatever comes again is no news
            for _ in frames:
                pass
            return
        latest = 0
        for frame in frames:
            if timed:
                latest = max(latest, int(frame[ts].max().value // 1_000_000))
            for seq, piece, last in zip(frame["seq"].fillna(0), frame["piece"], frame["last"]):
                if seq >= nxt:  # a piece seen before is no news
                    waiting[int(seq)] = (bytes(piece) if piece is not None else b"", bool(last))
        rows = []
        while nxt in waiting and not ended:
            piece, ended = waiting.pop(nxt)
            nxt += 1
            done, start, history, open_ = advance(start, bytes(history), bytes(open_) + piece, ended, spec)
            for a, b, kind, fp in done:
                rows.append((key[0], no, a, b, b - a, kind, fp))
                no += 1
        if sum(len(p) for p, _ in waiting.values()) > most_parked:
            raise ValueError(f"over {most_parked} bytes of stream {key[0]} wait for its piece {nxt}")
        state.update((start, no, b"" if ended else bytes(history), b"" if ended else bytes(open_), nxt, None if ended or not waiting else pickle.dumps(waiting), ended))
        if timed:
            state.setTimeoutTimestamp(max(latest, state.getCurrentWatermarkMs()) + idle_ms)
        if rows:
            yield pd.DataFrame(rows, columns=OUT.names)

    marked = pieces.withWatermark(ts, delay) if timed else pieces
    rows = marked.select("stream_id", "seq", "piece", "last", *([ts] if timed else [])).groupBy("stream_id")
    if pieces.isStreaming:
        return rows.applyInPandasWithState(step, OUT, STATE, "append", "EventTimeTimeout" if timed else "NoTimeout")

    def at_once(key, frame: pd.DataFrame) -> pd.DataFrame:
        return next(step(key, [frame], _Fresh()), pd.DataFrame([], columns=OUT.names))

    return rows.applyInPandas(at_once, OUT)


class _Fresh:
    """The state of a stream not seen before."""

    exists = False

    def update(self, value) -> None:
        pass

    def remove(self) -> None:
        pass
