"""Lookup tables of the hash families, all built from a rule."""

from __future__ import annotations

from functools import lru_cache

import numpy as np

POLYNOMIAL = 0xEDB88320  # reflected CRC-32 generator, fixed value
MULTIPLIER = 0x01000193
U32 = np.uint32


@lru_cache(maxsize=None)
def crc_enter() -> np.ndarray:
    t = np.arange(256, dtype=U32)
    for _ in range(8):
        t = np.where(t & 1, (t >> U32(1)) ^ U32(POLYNOMIAL), t >> U32(1)).astype(U32)
    return t


def crc_zeros(state: np.ndarray, n: int) -> np.ndarray:
    """States after n further zero bytes."""
    t, s = crc_enter(), np.asarray(state, U32)
    for _ in range(n):
        s = (s >> U32(8)) ^ t[s & U32(255)]
    return s


@lru_cache(maxsize=64)
def crc_leave(window: int) -> np.ndarray:
    """What a byte still contributes when window - 1 bytes have come after it."""
    return crc_zeros(crc_enter(), window - 1)


@lru_cache(maxsize=64)
def crc_advance(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Tables of the linear map "n zero bytes follow", by low and high half of the state."""
    bits = crc_zeros(U32(1) << np.arange(32, dtype=U32), min(n, 1)) if n <= 1 else _twice(crc_advance(n // 2), n)
    half = np.zeros((2, 1 << 16), U32)
    for k in range(16):
        step = 1 << k
        half[0, step : 2 * step] = half[0, :step] ^ bits[k]
        half[1, step : 2 * step] = half[1, :step] ^ bits[16 + k]
    return half[0], half[1]


def _twice(tables: tuple[np.ndarray, np.ndarray], n: int) -> np.ndarray:
    bits = U32(1) << np.arange(32, dtype=U32)
    out = apply(tables, apply(tables, bits))
    return crc_zeros(out, 1) if n % 2 else out


def apply(tables: tuple[np.ndarray, np.ndarray], x: np.ndarray) -> np.ndarray:
    return tables[0][x & U32(0xFFFF)] ^ tables[1][x >> U32(16)]


@lru_cache(maxsize=None)
def random_bytes_table() -> np.ndarray:
    """A fixed pseudo-random value per byte for the table-driven families."""
    x = np.arange(1, 257, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    x ^= x >> np.uint64(29)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    return ((x ^ (x >> np.uint64(32))) & np.uint64(0xFFFFFFFF)).astype(U32)


def rotate(x: np.ndarray, n: int) -> np.ndarray:
    n %= 32
    return x if not n else ((x << U32(n)) | (x >> U32(32 - n))).astype(U32)
