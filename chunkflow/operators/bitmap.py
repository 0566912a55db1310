"""Candidate bit arrays, and stage 2 over them with words of several sizes."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..schemas import keys_of
from ..spec import ChunkSpec


def pack_bits(positions: np.ndarray, n: int) -> bytes:
    """n bits, little-endian; position e (an exclusive end) is bit e - 1."""
    bits = np.zeros(n, np.uint8)
    bits[np.asarray(positions, np.int64) - 1] = 1
    return np.packbits(bits, bitorder="little").tobytes()


def unpack_bits(bits: bytes, n: int) -> np.ndarray:
    return np.flatnonzero(np.unpackbits(np.frombuffer(bits, np.uint8), bitorder="little", count=n)) + 1


def bitmap_bytes(n: int) -> int:
    return -(-n // 8)


def candidate_bitmaps(cands: DataFrame) -> DataFrame:
    """Spark's own bitmaps: keys, bucket, bits; disjoint buckets need no shared state."""
    keys = keys_of(cands)
    bit = F.col("pos") - 1
    return cands.groupBy(*keys, F.bitmap_bucket_number(bit).alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(bit)).alias("bits"))


def scan_bits(bits: bytes, n: int, spec: ChunkSpec, word: int = 512) -> tuple[list[int], dict[str, int]]:
    """Cuts of an n-byte stream from its bit array, and the tests made: words looked at, and bits looked at.

    word 1 tests bit by bit. word 8, 32 or 64 skips zero words. word 512 tests 16 words of 32 bits at once and takes the first that is not zero."""
    tests = {"words": 0, "bits": 0}
    raw = np.frombuffer(bits + bytes(-len(bits) % 64), np.uint8)
    flat = np.unpackbits(raw, bitorder="little")
    width = 32 if word == 512 else word
    words = flat.reshape(-1, width).any(axis=1) if word > 1 else None
    groups = words.reshape(-1, 16).any(axis=1) if word == 512 else None

    def first(lo: int, hi: int) -> int:
        """Smallest set bit in [lo, hi], or -1."""
        i = lo
        while i <= hi:
            if word == 1:
                tests["bits"] += 1
                if flat[i]:
                    return i
                i += 1
                continue
            k = i // width
            if word == 512 and k % 16 == 0:
                tests["words"] += 1
                if not groups[k // 16]:
                    i = (k + 16) * width
                    continue
                ahead = np.flatnonzero(words[k : k + 16])
                k += int(ahead[0])
                i = max(i, k * width)
            else:
                tests["words"] += 1
                if not words[k]:
                    i = (k + 1) * width
                    continue
            for j in range(i, min((k + 1) * width, hi + 1)):
                tests["bits"] += 1
                if flat[j]:
                    return j
            i = (k + 1) * width
        return -1

    cuts, start = [], 0
    while start < n:
        top = min(start + spec.max, n)
        found = first(start + spec.min - 1, top - 1) if start + spec.min <= n else -1
        start = found + 1 if found >= 0 else top
        cuts.append(start)
    return cuts, tests
