import random

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from chunkflow.operators.baselines import hashed_of, sequential_scan
from chunkflow.operators.bitmap import pack_bits, scan_bits, unpack_bits
from chunkflow.operators.select import cuts_sparse, entry_map
from chunkflow.plans.experiments import segment_cuts
from chunkflow.rollhash.kernels import match_ends
from chunkflow.spec import ChunkSpec, SegmentSpec

HAND = ChunkSpec(3, 8, 10, window=1)


@pytest.mark.parametrize(
    "n, cands, want",
    [
        (0, [], []), (2, [], [2]), (25, [], [10, 20, 25]), (25, [2, 3], [3, 13, 23, 25]), (25, [10], [10, 20, 25]), (25, [11], [10, 20, 25]), (25, [12, 14], [10, 14, 24, 25]), (12, [12], [10, 12]),
    ],
)
def test_hand_cases(n, cands, want):
    assert cuts_sparse(cands, n, HAND) == want
    for word in (1, 8, 32, 64, 512):
        assert scan_bits(pack_bits(np.array(cands, int), n), n, HAND, word)[0] == want


@settings(max_examples=150, deadline=None)
@given(st.data())
def test_all_scans_and_range_maps_agree(data):
    most = data.draw(st.integers(1, 40))
    spec = ChunkSpec(data.draw(st.integers(1, most)), 8, most, window=1)
    n = data.draw(st.integers(0, 300))
    cands = sorted(data.draw(st.sets(st.integers(1, max(n, 1)), max_size=60))) if n else []
    want = cuts_sparse(cands, n, spec)
    for word in (1, 8, 32, 64, 512):
        assert scan_bits(pack_bits(np.array(cands, int), n), n, spec, word)[0] == want
    # the state that crosses a range is the last candidate cut; the map gives it for any entry
    width = data.draw(st.integers(1, 50))
    p = no = 0
    for r in range(0, n, width):
        inside = [c for c in cands if r < c <= r + width]
        q = p
        for x in inside:
            if (x - q - 1) % spec.max + 1 >= spec.min:
                q = x
        table = entry_map(inside, spec)
        got, more = next(((e, (x - p - 1) // spec.max + 1 + cuts) for a, b, x, e, cuts in table if a <= p % spec.max <= b), (p, 0))
        no += more
        assert got == q and no == (want.index(q) + 1 if q else 0)
        p = q


def test_sequential_scan_equals_two_stages_and_counts_its_bytes():
    r = random.Random(5)
    for n in (0, 5, 63, 64, 65, 1024, 9000):
        buf = r.randbytes(n)
        spec = ChunkSpec(64, 256, 1024, window=16)
        cuts, hashed = sequential_scan(buf, spec)
        assert cuts == cuts_sparse(match_ends(buf, spec), n, spec)
        assert hashed == hashed_of(cuts, spec) <= n + 16 * len(cuts)


def test_segment_cuts_equal_segments_chunked_alone():
    buf, spec = random.Random(7).randbytes(5000), ChunkSpec(32, 64, 256, window=16)
    for size in (100, 512, 5000, 9999):
        want = []
        for s in range(0, len(buf), size):
            part = buf[s : s + size]
            want += [s + c for c in cuts_sparse(match_ends(part, spec), len(part), spec)]
        assert segment_cuts(match_ends(buf, spec), len(buf), spec, size) == want


def test_bits_round_trip_and_skip_words():
    pos = np.array([1, 9, 64, 100])
    assert unpack_bits(pack_bits(pos, 100), 100).tolist() == pos.tolist()
    n, spec = 200_000, ChunkSpec(64, 4096, 65536, window=16)
    at = np.sort(np.random.default_rng(1).choice(np.arange(1, n), 50, replace=False))
    tests = {w: scan_bits(pack_bits(at, n), n, spec, w)[1] for w in (1, 32, 512)}
    assert tests[1]["bits"] > 10 * (tests[32]["words"] + tests[32]["bits"]) > 10 * (tests[512]["words"] + tests[512]["bits"])


def test_specs_are_checked():
    for bad in (dict(min=5, avg=4, max=3), dict(min=1, avg=4, max=3, family="x"), dict(min=1, avg=4, max=3, target=4)):
        with pytest.raises(ValueError):
            ChunkSpec(**bad)
    with pytest.raises(ValueError):
        SegmentSpec(halo="up")
    with pytest.warns(UserWarning):
        ChunkSpec(1, 4, 8, window=16)
