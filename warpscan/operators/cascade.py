"""The cascade of lower bounds in front of the exact distance."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

from ..functions import kernels as k

STAGES = ("endpoints", "envelope", "swapped")


@dataclass(frozen=True)
class Cascade:
    """Bounds in order; a window stops at the first that exceeds the threshold, else it survives.

    ``depth`` extends the endpoint bound; ``block`` tests the whole block first (values as they are only); ``early`` sums the
    envelope bound from the query's largest values on and stops, window by window, once it is over the threshold.
    """

    stages: tuple[str, ...] = STAGES
    depth: int = 1
    block: bool = False
    early: bool = False

    def __post_init__(self):
        if unknown := set(self.stages) - set(STAGES):
            raise ValueError(f"unknown bounds {unknown}")

    def skips(self, windows: k.Windows, plan: k.Plan, limit: float) -> bool:
        """Whether no window of the block can be as close as limit."""
        if not self.block or plan.norm != "none" or not np.isfinite(limit) or not windows.count:
            return False
        return k.block_bound(windows.vals.min(), windows.vals.max(), plan.q, plan.cost) > k.slack(limit)

    def run(self, windows: k.Windows, plan: k.Plan, a: int, b: int, limit: float, at: np.ndarray | None = None, seen: dict | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, dict[str, int]]:
        """Of windows a to b - 1 (or those in ``at``): survivors, their best bound, its parts by position, whether those belong to the
        query's positions, and how many windows each stage stopped.  ``seen`` takes each stage's windows and bounds."""
        w = windows.lanes(a, b) if at is None else windows.pick(at)
        place = np.arange(a, b)[: len(w)] if at is None else at
        alive = np.arange(len(w))
        lb = np.zeros(len(w))
        parts = np.zeros((len(w), plan.n))
        by_query = np.zeros(len(w), bool)
        counts = {}
        for stage in self.stages:
            if not len(alive):
                counts[stage] = 0
                continue
            if stage == "endpoints":
                bound, own = k.endpoints(w[alive], plan.q, plan.cost, self.depth), None
            elif stage == "envelope":
                if self.early and np.isfinite(limit):
                    so_far, _ = k.early_bound(w[alive], plan.lower, plan.upper, plan.order, limit, plan.cost)
                    live = so_far <= k.slack(limit)
                    if seen is not None:
                        seen.setdefault(stage, []).append((alive[~live], so_far[~live]))
                    counts[stage] = int((~live).sum())
                    alive = alive[live]
                own = k.outside(w[alive], plan.lower, plan.upper, plan.cost)
                bound = own.sum(1)
            else:
                lo, hi = windows.data_envelope(plan.r, place[alive])
                own = k.outside(plan.q, lo, hi, plan.cost)
                bound = own.sum(1)
            if own is not None:
                # the larger envelope bound travels with the candidate
                best = (bound > parts[alive].sum(1)) | (stage == "envelope")
                parts[alive[best]], by_query[alive[best]] = own[best], stage == "swapped"
            lb[alive] = np.maximum(lb[alive], bound)
            stay = bound <= k.slack(limit)
            if seen is not None:
                seen.setdefault(stage, []).append((alive, bound))
            counts[stage] = counts.get(stage, 0) + int((~stay).sum())
            alive = alive[stay]
        return place[alive], lb[alive], parts[alive], by_query[alive], counts

    def in_order(self, windows: k.Windows, plan: k.Plan, a: int, b: int, limit: float) -> tuple[np.ndarray, np.ndarray, dict[str, int]]:
        """Windows a to b - 1 as if each came after the one before, under the least of limit and of the distances before it: those that
        reach the exact distance, their distances, and how many windows each stage stopped.

        All are looked at together under ``limit``.  A threshold only falls, so what is stopped under limit is stopped under a window's
        own threshold too, at that stage or at an earlier one, which its bounds tell.
        """
        seen: dict = {}
        at, _, parts, by_query, _ = self.run(windows, plan, a, b, limit, seen=seen)
        distance = np.full(b - a, np.inf)
        distance[at - a] = exact(windows, plan, at, limit, parts, by_query) if self.stages else exact(windows, plan, at, limit)
        own = np.minimum(limit, np.concatenate([[np.inf], np.minimum.accumulate(distance)[:-1]]))
        bar, alive, counts = k.slack(own), np.ones(b - a, bool), {}
        for stage in self.stages:
            stopped = np.zeros(b - a, bool)
            for rows, bound in seen.get(stage, []):
                stopped[rows] = bound > bar[rows]
            stopped &= alive
            counts[stage] = int(stopped.sum())
            alive &= ~stopped
        return a + np.flatnonzero(alive), distance[alive], counts


def exact(windows: k.Windows, plan: k.Plan, at: np.ndarray, limit: float | None, parts: np.ndarray | None = None, by_query: np.ndarray | None = None) -> np.ndarray:
    """Distances of chosen windows, given up above limit with the help of their bounds' parts."""
    out = np.full(len(at), np.inf)
    if plan.program == "diagonal":
        out = k.warp_diagonal(windows.pick(at), plan.q, plan.cost, plan.band)
        return out if limit is None else np.where(out > k.slack(limit), np.inf, out)
    if limit is None or not np.isfinite(limit):
        return k.warp_batch(windows.pick(at), plan.q, plan.cost, plan.band)
    sides = [(slice(None), "window")] if parts is None else [(np.flatnonzero(~by_query), "window"), (np.flatnonzero(by_query), "query")]
    for rows, side in sides:
        own = at[rows]
        if len(own):
            out[rows] = k.warp_batch(windows.pick(own), plan.q, plan.cost, plan.band, limit, None if parts is None else parts[rows], side)
    return out
