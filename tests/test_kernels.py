"""Invariants of distances and bounds, and the worked examples."""

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from warpscan.functions import kernels as k
from warpscan.operators.cascade import STAGES, Cascade, exact

values = st.floats(-100, 100, allow_nan=False, width=32)
pair = st.integers(1, 12).flatmap(lambda n: st.tuples(st.lists(values, min_size=n, max_size=n), st.lists(values, min_size=n, max_size=n)))


def one(x, y, **o):
    return float(k.warp_batch(np.array([x], float), np.array(y, float), **o)[0])


@pytest.mark.parametrize("x,y,want", [([1, 2, 3], [1, 3, 3], 1), ([0, 0, 1], [0, 1, 1], 0), ([5], [2], 3), ([0, 4], [4, 0], 8)])
def test_worked_examples(x, y, want):
    assert one(x, y) == want
    assert float(k.warp_diagonal(np.array([x], float), np.array(y, float))[0]) == want
    assert sum(c for *_, c in k.warp_path(x, y)) == want


@settings(max_examples=60, deadline=None)
@given(pair)
def test_distance_invariants(xy):
    x, y = xy
    assert one(x, x) == 0
    assert one(x, y) >= 0
    assert one(x, y) == pytest.approx(one(y, x), abs=1e-6)
    assert one(x, y) == pytest.approx(one(x[::-1], y[::-1]), abs=1e-6)
    lock = float(np.abs(np.array(x) - np.array(y)).sum())
    wide, narrow = one(x, y, band=3), one(x, y, band=1)
    assert one(x, y) <= wide + 1e-6 <= narrow + 2e-6 <= lock + 3e-6
    assert one(x, y, band=0) == pytest.approx(lock, abs=1e-6)
    assert float(k.warp_diagonal(np.array([x], float), np.array(y, float), band=2)[0]) == pytest.approx(one(x, y, band=2), abs=1e-6)
    assert sum(c for *_, c in k.warp_path(x, y)) == pytest.approx(one(x, y), abs=1e-6)


@settings(max_examples=40, deadline=None)
@given(pair, st.sampled_from(["abs", "sq"]), st.sampled_from([None, 0, 1, 3]), st.sampled_from(["none", "z"]))
def test_bounds_are_sound_and_abandoning_is_exact(xy, cost, band, norm):
    x, y = xy
    plan = k.prepare("q", y, cost, band, norm)
    vals = np.array(x + y[::-1] + x, float)
    w = k.Windows.of(vals, plan.n, len(vals), norm)
    d = k.warp_batch(w.lanes(0, w.count), plan.q, cost, band)
    for stage in STAGES:
        for depth in (1, 2, 3):
            at, lb, parts, _, _ = Cascade((stage,), depth).run(w, plan, 0, w.count, np.inf)
            assert (lb <= d[at] * (1 + 1e-6) + 1e-6).all()
            if stage != "endpoints":
                assert np.allclose(parts.sum(1), lb)
    limit = float(np.sort(d)[len(d) // 2])
    at, _, parts, side, counts = Cascade().run(w, plan, 0, w.count, limit)
    got = exact(w, plan, at, limit, parts, side)
    assert set(np.flatnonzero(d <= limit)) <= set(at)
    inside = d[at] <= limit
    assert np.allclose(got[inside], d[at][inside], atol=1e-6)
    assert sum(counts.values()) + len(at) == w.count


def test_unequal_lengths_and_empties():
    assert one([0, 0, 1], [0, 1]) == 0
    assert one([], []) == 0
    assert one([], [1.0]) == np.inf


def test_envelope_is_the_window_minimum_and_maximum():
    rng = np.random.default_rng(1)
    for n in (1, 2, 7, 33):
        x = rng.normal(size=n)
        for r in (0, 1, 2, 5, n, 2 * n):
            lo, hi = k.envelope(x, r)
            for i in range(n):
                part = x[max(0, i - r) : i + r + 1]
                assert lo[i] == part.min() and hi[i] == part.max()


def test_early_bound_and_block_bound():
    rng = np.random.default_rng(2)
    q = rng.normal(size=20)
    plan = k.prepare("q", q, band=2)
    w = rng.normal(size=(50, 20)) + 1
    full = k.outside(w, plan.lower, plan.upper, "abs").sum(1)
    total, used = k.early_bound(w, plan.lower, plan.upper, plan.order, float(np.median(full)), "abs")
    assert np.allclose(total[used == 20], full[used == 20])
    assert (total <= full + 1e-9).all()
    d = k.warp_batch(w, q, band=2)
    assert (k.block_bound(w.min(), w.max(), q, "abs") <= d).all()


def test_constant_windows_normalise_to_zero():
    assert (k.zscore(np.full((2, 5), 0.1)) == 0).all()
    with pytest.raises(ValueError):
        k.prepare("q", [1.0, float("nan")])
