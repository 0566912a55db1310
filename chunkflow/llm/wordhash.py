"""Vectorised word and word-window hashes over Arrow text buffers, and packed runs of (hash, document, place).

Words are ``[^\\x20\\x09-\\x0D]+`` of the UTF-8 bytes. A word's hash chains its 8-byte lanes through a keyed avalanche; a window's hash joins those
of its halves the same way, so neither is a polynomial whose collisions can be written down. The key is drawn by the caller for each run (``fresh_key``): equal
words are equal within a run, and no text can be made to collide in advance. Two keys give two independent hashes. A Python loop touches words of over 64 bytes only.
"""

from __future__ import annotations

import secrets
from hashlib import blake2b

import numpy as np
import zstandard

from .common import mix64

#: Bytes and rows of text that are hashed at once; a single longer text is taken alone.
BLOCK_BYTES, BLOCK_ROWS = 1 << 20, 4096
LONG_WORD = 64
_ODD = np.uint64(0x9E3779B97F4A7C15)  # a fixed odd value
_LANE = [np.uint64((1 << 8 * k) - 1) for k in range(8)] + [np.uint64((1 << 64) - 1)]
_MASKS = np.array(_LANE)


def fresh_key() -> int:
    return secrets.randbits(64)


def blocks(offsets: np.ndarray, most: int = BLOCK_BYTES, rows: int = BLOCK_ROWS):
    """Row ranges of at most ``most`` bytes and ``rows`` rows, or of one row."""
    at, n = 0, len(offsets) - 1
    while at < n:
        to = min(at + rows, max(at + 1, int(np.searchsorted(offsets, offsets[at] + most, "right")) - 1))
        yield at, to
        at = to


def join(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Hash of a pair of hashes; the order counts."""
    h = a * _ODD
    h ^= a >> np.uint64(29)
    h += b
    return mix64(h)


class Words:
    """Words of some rows: byte ranges, row of each word, hashes."""

    def __init__(self, raw: np.ndarray, offsets: np.ndarray, lower: bool = False, key: int = 0):
        n = len(raw)
        solid = ~((raw == 32) | ((raw >= 9) & (raw <= 13)))
        before = np.r_[False, solid[:-1]] if n else solid
        after = np.r_[solid[1:], False] if n else solid
        inner = offsets[:-1][offsets[:-1] < n]
        before[inner] = False
        ends = offsets[1:][offsets[1:] > offsets[:-1]]
        after[ends - 1] = False
        self.start, self.end = np.flatnonzero(solid & ~before), np.flatnonzero(solid & ~after) + 1
        self.first = np.searchsorted(self.start, offsets)  # of each row; the last is the number of words
        self.count = np.diff(self.first)
        self.row = np.repeat(np.arange(len(offsets) - 1), self.count)
        self.place = np.arange(len(self.start)) - self.first[:-1][self.row]
        if lower:
            raw = np.where((raw >= 65) & (raw <= 90), raw + 32, raw).astype(np.uint8)
        self.raw, self.key = raw, key
        self.hash = self.keyed(key)

    def keyed(self, key: int) -> np.ndarray:
        """Hash of every word under a key."""
        raw, size = self.raw, self.end - self.start
        padded = np.r_[raw, np.zeros(8, np.uint8)]
        lanes = np.ndarray((len(raw) + 1,), "<u8", padded, strides=(1,))  # the eight bytes from each byte on
        h = mix64(mix64(np.array([key], np.uint64)) ^ size.astype(np.uint64) * _ODD)
        live = np.arange(len(size))
        for k in range(0, LONG_WORD, 8):
            live = live[size[live] > k]
            if not len(live):
                break
            lane = lanes[self.start[live] + k] & _MASKS[np.minimum(size[live] - k, 8)]
            h[live] = mix64(join(h[live], lane))
        for i in np.flatnonzero(size > LONG_WORD):
            digest = blake2b(raw[self.start[i] : self.end[i]].tobytes(), digest_size=8, key=int(key).to_bytes(8, "little")).digest()
            h[i] = int.from_bytes(digest, "little")
        return h

    def windows(self, size: int, second: bool = False) -> np.ndarray:
        """Hash of the ``size`` words from each word on (meaningless where fewer are left in the row). The second is independent of the first."""
        part = self.keyed(self.key ^ 0xC2B2AE3D27D4EB4F) if second else self.hash
        done, width = None, 0
        for bit in range(size.bit_length()):
            if size >> bit & 1:
                done = part if done is None else join(part, _ahead(done, 1 << bit))
                width += 1 << bit
            if size >> (bit + 1):
                part = join(part, _ahead(part, 1 << bit))
        return mix64(done + np.uint64(size))

    def room(self, size: int) -> np.ndarray:
        """Whether ``size`` words are left in the row from each word on."""
        return self.place + size <= self.count[self.row]


def _ahead(h: np.ndarray, n: int) -> np.ndarray:
    return np.r_[h[n:], np.zeros(min(n, len(h)), np.uint64)]


def pack(hashes: list[np.ndarray], ids: np.ndarray, places: np.ndarray) -> bytes:
    """A run sorted by (id, place): hash columns as bytes, ids and places as differences, compressed."""
    order = np.lexsort((places, ids))
    ids, places = ids[order].astype(np.int64), places[order].astype(np.int32)
    cols = [h[order].tobytes() for h in hashes]
    cols += [np.diff(ids, prepend=np.int64(0)).tobytes(), np.diff(places, prepend=np.int32(0)).tobytes()]
    return len(ids).to_bytes(4, "little") + zstandard.ZstdCompressor(level=1).compress(b"".join(cols))


def unpack(blobs: list[bytes], kinds: list[str]) -> tuple[list[np.ndarray], np.ndarray, np.ndarray]:
    parts = []
    for b in blobs:
        n, data, at, cols = int.from_bytes(b[:4], "little"), zstandard.ZstdDecompressor().decompress(b[4:]), 0, []
        for k in [*kinds, "<i8", "<i4"]:
            width = np.dtype(k).itemsize * n
            cols.append(np.frombuffer(data, k, n, at))
            at += width
        parts.append(cols)
    joined = [np.concatenate([p[k] for p in parts]) for k in range(len(kinds))]
    ids = np.concatenate([np.cumsum(p[-2]) for p in parts])
    places = np.concatenate([np.cumsum(p[-1], dtype=np.int32) for p in parts])
    return joined, ids, places


def bucket_of(h: np.ndarray, buckets: int) -> np.ndarray:
    return (((h >> np.uint64(32)) * np.uint64(buckets)) >> np.uint64(32)).astype(np.int64)
