"""The worked example of bounds, and soundness on random data."""

from fractions import Fraction

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from rankstore.functions.budget import picks
from rankstore.operators.bounds import combine, filters, from_summary
from rankstore.queries import example_sources
from rankstore.sketch.gk import GKSketch
from rankstore.sketch.qdigest import QDigest

Q, E = Fraction(1, 4), Fraction(1, 8)


def test_example_rows():
    low = combine(example_sources(), "figure", Q, E, clamp=False)
    assert low.value.tolist() == [1, 2, 25, 50, 51, 75, 100, 101, 101, 125, 150, 151, 175, 200, 201, 401, 438, 452, 480, 520, 530, 565, 595, 600]
    assert low.low.tolist() == [0, 0, 25, 50, 100, 125, 150, 200, 200, 225, 250, 300, 325, 350, 400, 400, 425, 450, 475, 500, 525, 550, 575, 600]
    assert low.high.tolist() == [25, 75, 100, 125, 175, 200, 225, 300, 300, 325, 350, 400, 425, 450, 500, 525, 550, 575, 600, 625, 650, 675, 700, 725]
    paper = combine(example_sources(), "paper", Q, E, clamp=False)
    assert paper.high[15:].tolist() == [x + 25 for x in low.high[15:].tolist()]


def test_example_filters():
    ts = combine(example_sources(), "paper", Q, E, clamp=False)
    assert filters(ts, 300, 0, 600) == (101, 151)
    assert filters(ts, 150, 0, 600) == (50, 100)
    assert filters(ts, 450, 0, 600) == (200, 452)
    assert filters(ts, 1, 0, 600)[0] == 0 and filters(ts, 20, 0, 600)[0] == 0


@settings(max_examples=40, deadline=None)
@given(st.lists(st.lists(st.integers(-50, 50), min_size=1, max_size=80), min_size=1, max_size=4), st.integers(2, 9))
def test_tracked_bounds_hold(parts, cuts):
    sources, everything = [], []
    for p in parts:
        v = np.sort(np.array(p, np.int64))
        ranks = sorted(set(picks(len(v), Fraction(1, cuts))))
        sources.append(from_summary(v[np.array(ranks) - 1], ranks, len(v)))
        everything += p
    ts = combine(sources)
    true = np.searchsorted(np.sort(everything), ts.value, "right")
    assert (ts.low <= true).all() and (true <= ts.high).all()
    assert (ts.high - ts.low <= len(everything) / cuts + len(parts) + 1).all()


def arrivals():
    rng = np.random.default_rng(5)
    n = 10_000
    return {"up": np.arange(n), "down": np.arange(n)[::-1], "zigzag": np.stack([np.arange(n // 2), np.arange(n)[::-1][: n // 2]], 1).ravel(), "shuffled": rng.permutation(n), "one value": np.full(n, 3), "two values": rng.integers(0, 2, n)}


@pytest.mark.parametrize("name", list(arrivals()))
def test_sketches_find_every_rank(name):
    x = arrivals()[name]
    gk, qd = GKSketch(0.02), QDigest(0.02, 14)
    for b in np.array_split(x, 30):
        gk.insert(b)
        qd.merge(QDigest.of(b, 0.02, 14))
    s = np.sort(x)
    for sketch in (gk, qd):
        for r in range(1, len(x) + 1, 97):
            v = sketch.query(r)
            lt, le = np.searchsorted(s, v, "left"), np.searchsorted(s, v, "right")
            assert max(0, lt + 1 - r, r - le) <= 0.02 * len(x)
        low, high = sketch.source().bounds(s)
        true = np.searchsorted(s, s, "right")
        assert (low <= true).all() and (true <= high).all()
    assert len(gk.value) <= 11 / (2 * 0.02) * np.log2(2 * 0.02 * len(x)) and gk.value[0] == s[0] and gk.value[-1] == s[-1]
    assert len(gk.summary(0.04)) == 26


def test_merged_sketches_and_copies():
    rng = np.random.default_rng(2)
    parts = [rng.integers(0, 1000, 777) for _ in range(9)]
    out = GKSketch(0.01)
    for p in parts:
        out.merge(GKSketch.load(GKSketch.of(p, 0.005).dump()))
    s = np.sort(np.concatenate(parts))
    low, high = out.source().bounds(s)
    true = np.searchsorted(s, s, "right")
    assert (low <= true).all() and (true <= high).all() and (high - low).max() <= 2 * 0.01 * len(s) + 1
    before = out.error()
    assert out.shrink(20) >= before and len(out.value) <= 20
