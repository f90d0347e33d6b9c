"""Warping distance and lower bounds on many windows at once (lanes), in NumPy.

Lanes are rows of a matrix of windows.  The dynamic program keeps two rows of n + 1 values
for each lane; every cell is cost + least(up, left, diagonal), added in this order, so all forms of
the distance give the same value.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np

#: A bound prunes only if it exceeds the threshold by more than rounding can explain.
REL, ABS = 1e-9, 1e-12


def slack(limit):
    return limit * (1 + REL) + ABS


def costs(x, y, cost: str):
    d = x - y
    return np.abs(d) if cost == "abs" else d * d


def half_width(n: int, m: int, band) -> int:
    """Cells off the diagonal that a path may use; a fraction of n, a count, or None for all."""
    if band is None:
        return max(n, m)
    r = int(np.ceil(band * n)) if isinstance(band, float) else int(band)
    return max(r, abs(n - m))


def warp_batch(w: np.ndarray, q: np.ndarray, cost: str = "abs", band=None, abandon_at=None, contrib=None, rows: str = "window") -> np.ndarray:
    """Distance of each row of w to q; infinite for lanes given up because they exceed ``abandon_at``.

    ``rows`` says which side the program steps along, and so what positions ``contrib`` (lanes x positions, or one row
    for all) bounds: after a row, its least cell plus the bounds of the rows to come is a lower bound.
    """
    lanes, n = w.shape
    m = len(q)
    out = np.full(lanes, np.inf)
    if lanes == 0:
        return out
    if n == 0 or m == 0:
        return np.zeros(lanes) if n == m else out
    r = half_width(n, m, band)
    outer, inner = (n, m) if rows == "window" else (m, n)
    wt = np.ascontiguousarray(w.T)
    live = np.arange(lanes)
    limit = None if abandon_at is None else np.broadcast_to(slack(np.asarray(abandon_at, float)), lanes)
    rest = None
    if contrib is not None:
        c = np.atleast_2d(contrib)
        rest = np.zeros((c.shape[0], outer + 1))
        rest[:, :-1] = np.cumsum(c[:, ::-1], axis=1)[:, ::-1]
    prev, cur = np.full((inner + 1, lanes), np.inf), np.full((inner + 1, lanes), np.inf)
    prev[0] = 0
    for i in range(outer):
        a, b = max(0, i - r), min(inner, i + r + 1)
        cur[a] = np.inf  # left of the band; what is right of it was never written
        step = costs(wt[i][None, :], q[a:b, None], cost) if rows == "window" else costs(wt[a:b], q[i], cost)
        for j in range(a, b):
            cell = np.minimum(prev[j + 1], cur[j], out=cur[j + 1])
            np.minimum(cell, prev[j], out=cell)
            cell += step[j - a]
        if limit is not None and i < outer - 1:
            low = cur[a + 1 : b + 1].min(0)
            if rest is not None:
                low = low + (rest[live, i + 1] if len(rest) > 1 else rest[0, i + 1])
            dead = low > limit[live]
            if dead.sum() * 4 >= len(live):
                keep = ~dead
                live, wt, cur = live[keep], wt[:, keep], cur[:, keep]
                if not len(live):
                    return out
                prev = np.full_like(cur, np.inf)
        prev, cur = cur, prev
    got = prev[inner]
    if limit is not None:
        got = np.where(got > limit[live], np.inf, got)
    out[live] = got
    return out


def warp_diagonal(w: np.ndarray, q: np.ndarray, cost: str = "abs", band=None) -> np.ndarray:
    """The same distance by anti-diagonals: vectors along the diagonal, for few lanes and long queries."""
    lanes, n = w.shape
    m = len(q)
    if n == 0 or m == 0:
        return np.zeros(lanes) if n == m else np.full(lanes, np.inf)
    r = half_width(n, m, band)
    two, one = np.full((lanes, n + 1), np.inf), np.full((lanes, n + 1), np.inf)
    two[:, 0] = 0  # diagonal 0 holds the origin; cell (i, j) lies on diagonal i + j at place i
    for d in range(2, n + m + 1):
        i = np.arange(max(1, d - m), min(n, d - 1) + 1)
        i = i[np.abs(2 * i - d) <= r]
        cur = np.full((lanes, n + 1), np.inf)
        if len(i):
            cur[:, i] = costs(w[:, i - 1], q[d - i - 1], cost) + np.minimum(np.minimum(one[:, i - 1], one[:, i]), two[:, i - 1])
        two, one = one, cur
    return one[:, n]


def warp_path(x, y, cost: str = "abs", band=None) -> list[tuple[int, int, float]]:
    """Cells (from 1) of a cheapest path and their costs; on ties diagonal, then up, then left."""
    x, y = np.asarray(x, float), np.asarray(y, float)
    n, m = len(x), len(y)
    if n == 0 or m == 0:
        return []
    r = half_width(n, m, band)
    d = np.full((n + 1, m + 1), np.inf)
    d[0, 0] = 0
    c = costs(x[:, None], y[None, :], cost)
    for i in range(1, n + 1):
        for j in range(max(1, i - r), min(m, i + r) + 1):
            d[i, j] = c[i - 1, j - 1] + min(d[i - 1, j], d[i, j - 1], d[i - 1, j - 1])
    out, i, j = [], n, m
    while i > 0 and j > 0:
        out.append((i, j, float(c[i - 1, j - 1])))
        _, _, i, j = min((d[i - 1, j - 1], 0, i - 1, j - 1), (d[i - 1, j], 1, i - 1, j), (d[i, j - 1], 2, i, j - 1))
    return out[::-1]


def sliding(x: np.ndarray, r: int, pick) -> np.ndarray:
    """Running minimum or maximum with half-width r along the last axis."""
    n = x.shape[-1]
    r = min(r, n)
    pad = np.full((*x.shape[:-1], r), np.inf if pick is np.minimum else -np.inf)
    wide = np.concatenate([pad, x, pad], axis=-1)
    # doubling: spans of 1, 2, 4 ... points, then two spans that cover 2 r + 1
    span, width = wide, 1
    while 2 * width <= 2 * r + 1:
        span = pick(span[..., :-width], span[..., width:])
        width *= 2
    more = 2 * r + 1 - width
    return pick(span[..., : span.shape[-1] - more], span[..., more:])[..., :n] if more else span[..., :n]


def envelope(q: np.ndarray, r: int) -> tuple[np.ndarray, np.ndarray]:
    return sliding(q, r, np.minimum), sliding(q, r, np.maximum)


def outside(x, lower, upper, cost: str):
    """Cost of the gap between x and the interval."""
    gap = np.maximum(np.maximum(lower - x, x - upper), 0.0)
    return gap if cost == "abs" else gap * gap


def endpoints(w: np.ndarray, q: np.ndarray, cost: str, depth: int = 1) -> np.ndarray:
    """Bound from the first and last cells of every path; with depth up to 3 from the cells next to them too."""
    n = len(q)
    first = costs(w[:, 0], q[0], cost)
    if n == 1:
        return first
    total = first + costs(w[:, -1], q[-1], cost)
    # after the corner, a path goes through one of the cells around it; the two ends must not share cells
    for k in range(1, min(depth, n // 2)):
        ahead = [costs(w[:, k], q[j], cost) for j in range(k + 1)] + [costs(w[:, j], q[k], cost) for j in range(k)]
        back = [costs(w[:, -1 - k], q[-1 - j], cost) for j in range(k + 1)] + [costs(w[:, -1 - j], q[-1 - k], cost) for j in range(k)]
        total = total + np.minimum.reduce(ahead) + np.minimum.reduce(back)
    return total


def block_bound(lo: float, hi: float, q: np.ndarray, cost: str) -> float:
    """No window of values within [lo, hi] is closer to q than this."""
    return float(outside(q, lo, hi, cost).sum())


def early_bound(w: np.ndarray, lower: np.ndarray, upper: np.ndarray, order: np.ndarray, limit: float, cost: str, piece: int = 8) -> tuple[np.ndarray, np.ndarray]:
    """The envelope bound summed in the given order and stopped, lane by lane, once over the limit: sums so far, terms used."""
    total, used, live = np.zeros(len(w)), np.zeros(len(w), int), np.arange(len(w))
    for a in range(0, len(order), piece):
        at = order[a : a + piece]
        total[live] += outside(w[np.ix_(live, at)], lower[at], upper[at], cost).sum(1)
        used[live] += len(at)
        live = live[total[live] <= slack(limit)]
        if not len(live):
            break
    return total, used


@dataclass(frozen=True)
class Plan:
    """A query made ready: values, envelope, half-width and options."""

    query_id: str
    q: np.ndarray
    cost: str
    band: object
    norm: str
    lower: np.ndarray
    upper: np.ndarray
    order: np.ndarray
    r: int
    program: str = "rows"  # or diagonal: the order of the dynamic program

    @property
    def n(self) -> int:
        return len(self.q)


def zscore(x: np.ndarray) -> np.ndarray:
    """Mean 0 and deviation 1 along the last axis; a constant gives zeros."""
    mean = x.mean(-1, keepdims=True)
    sd = x.std(-1, keepdims=True)
    with np.errstate(invalid="ignore", divide="ignore"):
        return np.where(sd > 1e-12, (x - mean) / sd, 0.0)


def prepare(query_id: str, q, cost: str = "abs", band=None, norm: str = "none", program: str = "rows") -> Plan:
    q = np.asarray(q, float)
    if cost not in ("abs", "sq") or norm not in ("none", "z") or program not in ("rows", "diagonal"):
        raise ValueError(f"unknown cost, norm or program: {cost}, {norm}, {program}")
    if not np.isfinite(q).all():
        raise ValueError("a query holds only finite numbers")
    if norm == "z":
        q = zscore(q)
    r = half_width(len(q), len(q), band)
    lower, upper = envelope(q, r) if len(q) else (q, q)
    return Plan(query_id, q, cost, band, norm, lower, upper, np.argsort(-np.abs(q), kind="stable"), r, program)


@dataclass
class Windows:
    """The windows of one block for one query length, as a view, with what bounds need of the block."""

    vals: np.ndarray
    n: int
    count: int
    norm: str
    _envelopes: dict = field(default_factory=dict)

    @classmethod
    def of(cls, vals: np.ndarray, n: int, n_own: int, norm: str) -> Windows:
        return cls(vals, n, max(0, min(n_own, len(vals) - n + 1)) if n > 0 else 0, norm)

    def lanes(self, a: int, b: int) -> np.ndarray:
        """Windows a to b - 1 (from 0), normalised if asked."""
        view = np.lib.stride_tricks.sliding_window_view(self.vals, self.n)[a:b]
        return zscore(view) if self.norm == "z" else view

    def raw(self, at: np.ndarray) -> np.ndarray:
        """Chosen windows as they are."""
        return np.lib.stride_tricks.sliding_window_view(self.vals, self.n)[at]

    def pick(self, at: np.ndarray) -> np.ndarray:
        view = self.raw(at)
        return zscore(view) if self.norm == "z" else view

    def data_envelope(self, r: int, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Envelope of the block around each chosen window: wider than the window's own, so bounds stay sound."""
        if r not in self._envelopes:
            self._envelopes[r] = sliding(self.vals, r, np.minimum), sliding(self.vals, r, np.maximum)
        lo, hi = self._envelopes[r]
        lo, hi = (np.lib.stride_tricks.sliding_window_view(x, self.n)[at] for x in (lo, hi))
        if self.norm == "z":
            # the same sums as in zscore, so a constant window is constant here too
            view = np.lib.stride_tricks.sliding_window_view(self.vals, self.n)[at]
            mean, sd = view.mean(-1, keepdims=True), view.std(-1, keepdims=True)
            with np.errstate(invalid="ignore", divide="ignore"):
                lo = np.where(sd > 1e-12, (lo - mean) / sd, -np.inf)
                hi = np.where(sd > 1e-12, (hi - mean) / sd, np.inf)
        return lo, hi
