"""Parameters of chunking and segmentation, with the named settings of the workloads."""

from __future__ import annotations

import warnings
from dataclasses import dataclass, replace

FAMILIES = ("crc32", "crc32_nofeedback", "polynomial", "gear", "buzhash")


@dataclass(frozen=True)
class ChunkSpec:
    """Size rule and match test. Sizes are bytes, inclusive at both ends; only a stream's last chunk may be below ``min``.

    A window that ends at byte e matches if its hash modulo ``avg`` is ``target`` (default avg - 1: runs of zero bytes then match nowhere)."""

    min: int
    avg: int
    max: int
    window: int = 256
    family: str = "crc32"
    target: int | None = None

    def __post_init__(self):
        if not 1 <= self.min <= self.max or self.avg < 1 or self.window < 1:
            raise ValueError(f"sizes out of order: {self}")
        if self.family not in FAMILIES:
            raise ValueError(f"unknown hash family {self.family}")
        if self.target is not None and not 0 <= self.target < self.avg:
            raise ValueError("target must lie in [0, avg)")
        if self.min < self.window:
            warnings.warn("min < window: windows may straddle the last cut; they are never reset at cuts here", stacklevel=2)

    @property
    def goal(self) -> int:
        return self.avg - 1 if self.target is None else self.target

    def matches(self, h):
        """Match test of a hash value or an array of them."""
        if self.avg & (self.avg - 1) == 0:
            return (h & (self.avg - 1)) == self.goal
        return (h % self.avg) == self.goal

    def matches_column(self, h):
        """The match test on a Spark column."""
        return h.bitwiseAND(self.avg - 1) == self.goal if self.avg & (self.avg - 1) == 0 else (h % self.avg) == self.goal

    def with_(self, **changes) -> ChunkSpec:
        return replace(self, **changes)

    @property
    def mean(self) -> float:
        """Expected length of a chunk of a long random stream."""
        return self.min + self.avg * (1 - (1 - 1 / self.avg) ** (self.max - self.min))


@dataclass(frozen=True)
class SegmentSpec:
    """Pieces of a stream that are hashed apart: ``bytes`` each, or ``count`` equal ones. ``batch`` adjacent pieces share one halo."""

    bytes: int = 1 << 20
    batch: int = 4
    halo: str = "right"
    count: int | None = None

    def __post_init__(self):
        if self.halo not in ("right", "left") or self.bytes < 1 or self.batch < 1:
            raise ValueError(f"bad segmentation: {self}")

    def size_for(self, n_bytes: int) -> int:
        return self.bytes if self.count is None else max(1, -(-n_bytes // self.count))


PUBLISHED = ChunkSpec(2048, 16384, 65536)
PUBLISHED_DEDUP = ChunkSpec(4096, 8192, 12288)
SCALED = ChunkSpec(256, 2048, 8192, window=32)
SCALED_DEDUP = ChunkSpec(512, 1024, 1536, window=32)
SMALL = ChunkSpec(64, 256, 1024, window=16)
SCALED_SEGMENTS = SegmentSpec(128 << 10)
SMALL_SEGMENTS = SegmentSpec(4 << 10)
