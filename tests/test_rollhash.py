import random
import zlib

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from chunkflow.rollhash.kernels import direct, hashes_doubling, hashes_lanes, hashes_scalar, match_ends
from chunkflow.rollhash.tables import crc_enter, crc_zeros
from chunkflow.spec import FAMILIES, ChunkSpec


@pytest.mark.parametrize("family", FAMILIES)
@pytest.mark.parametrize("w", [1, 2, 3, 4, 5, 16, 32, 33, 48])
def test_kernels_agree_with_the_hash_from_scratch(family, w):
    spec = ChunkSpec(300, 64, 900, window=w, family=family)
    for n in (0, w - 1, w, w + 1, 3 * w + 50):
        buf = random.Random(n).randbytes(n)
        want = [direct(buf, e, spec) for e in range(w, n + 1)]
        assert hashes_scalar(buf, spec) == want
        assert list(hashes_lanes(buf, spec, 7)) == want
        assert list(hashes_lanes(buf, spec, 3, serial=True)) == want
        assert list(hashes_doubling(buf, spec)) == want


def test_raw_crc_is_the_standard_one_up_to_a_constant():
    spec, buf = ChunkSpec(64, 64, 256, window=48), random.Random(1).randbytes(200)
    for e in range(48, 201):
        assert direct(buf, e, spec) == zlib.crc32(buf[e - 48 : e]) ^ zlib.crc32(bytes(48))


def test_without_feedback_only_four_bytes_count():
    spec = ChunkSpec(64, 64, 256, window=32, family="crc32_nofeedback")
    a, b = bytes(28) + b"abcd", b"x" * 28 + b"abcd"
    assert direct(a, 32, spec) == direct(b, 32, spec)
    assert direct(a, 32, spec.with_(family="crc32")) != direct(b, 32, spec.with_(family="crc32"))


def test_zero_runs_match_nowhere_by_default():
    assert not len(match_ends(bytes(5000), ChunkSpec(64, 256, 1024, window=16)))
    assert len(match_ends(bytes(5000), ChunkSpec(64, 256, 1024, window=16, target=0))) == 5000 - 15


def test_advance_is_linear():
    t = crc_enter()
    assert (crc_zeros(t ^ t[::-1], 9) == crc_zeros(t, 9) ^ crc_zeros(t[::-1].copy(), 9)).all()


@settings(max_examples=40, deadline=None)
@given(st.binary(max_size=400), st.sampled_from(FAMILIES), st.integers(1, 20), st.integers(1, 40))
def test_match_ends_by_all_kernels(buf, family, w, avg):
    spec = ChunkSpec(30, avg, 90, window=w, family=family)
    want = match_ends(buf, spec, "scalar").tolist()
    for kernel in ("auto", "lanes", "doubling", "lanes_serial"):
        assert match_ends(buf, spec, kernel, 5).tolist() == want


def test_tiles_and_long_buffers(monkeypatch):
    from chunkflow.rollhash import kernels

    buf = np.random.default_rng(3).integers(0, 256, 20_000, dtype=np.uint8).tobytes()
    spec = ChunkSpec(64, 100, 1024, window=33)
    want = match_ends(buf, spec, "lanes", 64).tolist()
    monkeypatch.setattr(kernels, "TILE", 777)
    assert match_ends(buf, spec, "doubling").tolist() == want and want
