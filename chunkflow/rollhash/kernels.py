"""Kernels: all window hashes, or all matching window ends, of a byte buffer.

Every kernel returns, for a buffer of n bytes and window w, results for window ends w..n; they differ in how they get there:

* ``scalar``: one rolling state, byte by byte;
* ``lanes``: the buffer cut into equal parts whose rolling states advance together, one gathered table lookup per step for all;
* ``lanes_serial``: the same with one lookup per lane (an ablation of the gather);
* ``auto``: lanes for long buffers, doubling for short ones;
* ``doubling``: hashes of windows of length 2k from those of length k, as the families compose.
"""

from __future__ import annotations

import numpy as np

from ..spec import ChunkSpec
from .tables import MULTIPLIER, U32, apply, crc_advance, crc_enter, crc_leave, random_bytes_table, rotate

LANES = 8192
#: States that are kept before they are tested together.
LANE_BLOCK = 1 << 18
TILE = 1 << 15


def _steps(spec: ChunkSpec):
    """(enter, leave, step) where step(state, in_value, out_value) rolls by one byte; works on ints and on arrays alike."""
    w, f = spec.window, spec.family
    if f == "crc32":
        t = crc_enter()

        def step(s, b_in, b_out, enter, leave):
            s = s ^ leave[b_out]
            return (s >> 8) ^ enter[(s ^ b_in) & 255]

        return t, crc_leave(w), step
    if f == "crc32_nofeedback":
        t = crc_enter()
        gone = ((t.astype(np.uint64) << np.uint64(8 * min(w - 1, 7))) & np.uint64(0xFFFFFFFF)).astype(U32) if w < 5 else np.zeros(256, U32)
        return t, gone, lambda s, b_in, b_out, enter, leave: (((s ^ leave[b_out]) << 8) & 0xFFFFFFFF) ^ enter[b_in]
    if f == "polynomial":
        v = np.arange(1, 257, dtype=np.uint64)
        top = np.uint64(pow(MULTIPLIER, w - 1, 1 << 32))
        return v.astype(U32), ((v * top) & np.uint64(0xFFFFFFFF)).astype(U32), lambda s, b_in, b_out, enter, leave: ((s - leave[b_out]) * MULTIPLIER + enter[b_in]) & 0xFFFFFFFF
    t = random_bytes_table()
    if f == "gear":
        gone = ((t.astype(np.uint64) << np.uint64(w - 1)) & np.uint64(0xFFFFFFFF)).astype(U32) if w <= 32 else np.zeros(256, U32)
        return t, gone, lambda s, b_in, b_out, enter, leave: ((((s - leave[b_out]) & 0xFFFFFFFF) << 1) + enter[b_in]) & 0xFFFFFFFF
    return t, rotate(t, w - 1), lambda s, b_in, b_out, enter, leave: _rotl1(s ^ leave[b_out]) ^ enter[b_in]


def _rotl1(s):
    return ((s << 1) | (s >> 31)) & 0xFFFFFFFF


def direct(buf: bytes, end: int, spec: ChunkSpec) -> int:
    """Hash of the window that ends at ``end``, from scratch."""
    enter, _, step = _steps(spec)
    enter = [int(x) for x in enter]
    zero = [0] * 256
    s = 0
    for b in buf[end - spec.window : end]:
        s = step(s, b, 0, enter, zero)
    return s


def hashes_scalar(buf: bytes, spec: ChunkSpec) -> list[int]:
    w, n = spec.window, len(buf)
    if n < w:
        return []
    enter, leave, step = _steps(spec)
    enter, leave = [int(x) for x in enter], [int(x) for x in leave]
    s = direct(buf, w, spec)
    out = [s]
    for e in range(w, n):
        s = step(s, buf[e], buf[e - w], enter, leave)
        out.append(s)
    return out


def hashes_lanes(buf: bytes, spec: ChunkSpec, lanes: int = LANES, serial: bool = False) -> np.ndarray:
    """Lock-step lanes; each lane starts with its own first window, hashed from scratch by the same steps."""
    w, n = spec.window, len(buf)
    total = n - w + 1
    if total <= 0:
        return np.zeros(0, np.int64)
    out = np.concatenate(list(_lane_states(buf, spec, lanes, serial)))
    return out.T.ravel()[:total].astype(np.int64)


def _lane_states(buf: bytes, spec: ChunkSpec, lanes: int, serial: bool = False):
    """The lanes' states in blocks of steps (steps x lanes): lane l stands at window l * each + k in step k. Memory is a few blocks beside the buffer."""
    w, n = spec.window, len(buf)
    total = n - w + 1
    lanes = max(1, min(lanes, total))
    each = -(-total // lanes)
    padded = np.r_[np.frombuffer(buf, np.uint8), np.zeros(lanes * each + w - n, np.uint8)]
    view = np.lib.stride_tricks.as_strided(padded, (lanes, each + w - 1), (each, 1))
    enter, leave, step = _steps(spec)
    zero = np.zeros(256, U32)
    if serial:
        enter, leave, zero = _Serial(enter), _Serial(leave), _Serial(zero)
    s, none = np.zeros(lanes, U32), np.zeros(lanes, np.uint8)
    for b in np.ascontiguousarray(view[:, :w].T):
        s = step(s, b, none, enter, zero)
    yield s[None]
    block = max(1, LANE_BLOCK // lanes)
    for k in range(1, each, block):
        to = min(k + block, each)
        coming, gone = np.ascontiguousarray(view[:, k + w - 1 : to + w - 1].T), np.ascontiguousarray(view[:, k - 1 : to - 1].T)
        table = leave
        if not serial:  # what leaves does not depend on the state, so it is looked up for the whole block
            gone, table = leave[gone], _SAME
        out = np.empty((to - k, lanes), U32)
        for i in range(to - k):
            s = out[i] = step(s, coming[i], gone[i], enter, table)
        yield out


class _Same:
    """Stands for a table whose values were looked up before."""

    def __getitem__(self, value):
        return value


_SAME = _Same()


def match_ends_lanes(buf: bytes, spec: ChunkSpec, lanes: int = LANES, serial: bool = False) -> np.ndarray:
    """Matching window ends by lanes; only the matches are stored."""
    total = len(buf) - spec.window + 1
    if total <= 0:
        return np.zeros(0, np.int64)
    lanes = max(1, min(lanes, total))
    each, found, at = -(-total // lanes), [], 0
    for states in _lane_states(buf, spec, lanes, serial):
        step, lane = np.nonzero(spec.matches(states))
        found.append(lane * each + step + at)
        at += len(states)
    ends = np.sort(np.concatenate(found))
    return ends[ends < total] + spec.window


class _Serial:
    """A table that is looked up lane by lane instead of by one gather."""

    def __init__(self, table: np.ndarray):
        self.table = table.tolist()

    def __getitem__(self, index):
        return np.array([self.table[i] for i in index.tolist()], U32)


def hashes_doubling(buf: bytes | np.ndarray, spec: ChunkSpec) -> np.ndarray:
    """Window hashes by composition: a window is its first part, moved by the length of the second, joined with the second."""
    raw = np.frombuffer(buf, np.uint8) if isinstance(buf, bytes) else buf
    w, n, f = spec.window, len(raw), spec.family
    if n < w:
        return np.zeros(0, U32)
    if f == "crc32_nofeedback":
        w_eff = min(w, 4)
    elif f == "gear":
        w_eff = min(w, 32)
    else:
        w_eff = w
    one = {"polynomial": np.arange(1, 257, dtype=U32)}.get(f, crc_enter() if f.startswith("crc") else random_bytes_table())[raw]

    def moved(h: np.ndarray, k: int) -> np.ndarray:
        if f == "crc32":
            return apply(crc_advance(k), h)
        if f == "crc32_nofeedback":
            return h << U32(8 * k) if k < 4 else np.zeros_like(h)
        if f == "polynomial":
            return h * U32(pow(MULTIPLIER, k, 1 << 32))
        if f == "gear":
            return h << U32(k) if k < 32 else np.zeros_like(h)
        return rotate(h, k)

    join = np.bitwise_xor if f in ("crc32", "crc32_nofeedback", "buzhash") else np.add
    done, size, part, length = None, 0, one, 1
    rest = w_eff
    while rest:
        if rest & 1:  # append this power-of-two part to what is built so far
            if done is None:
                done, size = part, length
            else:
                m = len(part) - size
                done = join(moved(done[: m if m < len(done) else len(done)], length)[: len(part) - size], part[size:])
                size += length
        rest >>= 1
        if rest:
            part = join(moved(part[:-length], length), part[length:])
            length *= 2
    return done[w - w_eff :][: n - w + 1]


def match_ends(buf: bytes, spec: ChunkSpec, kernel: str = "auto", lanes: int = LANES) -> np.ndarray:
    """Ends (exclusive) of all windows of the buffer that match, ascending."""
    if kernel == "auto":  # lanes pay once there are many, and each is some windows long
        lanes = min(lanes, len(buf) // (4 * spec.window))
        kernel = "lanes" if lanes >= 512 else "doubling"
    if kernel == "scalar":
        h = np.array(hashes_scalar(buf, spec), np.int64)
    elif kernel in ("lanes", "lanes_serial"):
        return match_ends_lanes(buf, spec, lanes, kernel == "lanes_serial")
    elif kernel == "doubling":
        # tiles of the buffer stay in the processor's cache; each overlaps the next by a window
        raw, w, found = np.frombuffer(buf, np.uint8), spec.window, []
        for at in range(0, max(len(raw) - w + 1, 0), TILE):
            h = hashes_doubling(raw[at : at + TILE + w - 1], spec)
            found.append(np.flatnonzero(spec.matches(h.astype(np.int64) if spec.avg & (spec.avg - 1) else h)) + (at + w))
        return np.concatenate(found) if found else np.zeros(0, np.int64)
    else:
        raise ValueError(f"unknown kernel {kernel}")
    return np.flatnonzero(spec.matches(h)) + spec.window if len(h) else np.zeros(0, np.int64)
