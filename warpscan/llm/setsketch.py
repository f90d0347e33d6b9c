"""SetSketch registers: mergeable, locality-sensitive summaries of sets of 64-bit hashes.

Each element throws m exponential values at the registers, one each, in rising order: the
j-th falls into the j-th of m intervals of equal probability.  A register keeps the smallest
value x that it got, as the integer floor(1 - log_b x), cut to 0..q+1.  A set whose registers
are all smaller than the next interval needs no more values, so a large set costs about one
value for each element.  Registers of a union are the larger ones of the parts.

The share of equal registers grows with the Jaccard similarity, which gives bands to look
for candidates; with both sizes known, counts of larger, smaller and equal registers
give the similarity by maximum likelihood.
"""

from __future__ import annotations

import numpy as np

from .textkernel import U64, mix64

#: Registers, base and rate, and the largest register.
M, BASE, RATE, TOP = 128, 1.01, 20.0, 4095
_STEP = 0x9E3779B97F4A7C15


def registers(hashes: np.ndarray, at: np.ndarray) -> np.ndarray:
    """Registers (uint16, sets x M) of consecutive sets of hashes; ``at`` says where each set starts."""
    n = len(at) - 1
    low = np.ones(n * M)
    owner = np.repeat(np.arange(n), np.diff(at))
    first = (hashes & U64(M - 1)).astype(np.int64)
    stride = ((hashes >> U64(7)) & U64(M - 1)).astype(np.int64) | 1
    live = np.arange(len(hashes))
    for j in range(M):
        if not len(live):
            break
        doc = owner[live]
        part = (mix64(hashes[live] + U64((j + 1) * _STEP % (1 << 64))) >> U64(11)).astype(np.float64) * 2.0**-53
        np.minimum.at(low, doc * M + ((first[live] + j * stride[live]) & (M - 1)), (j + part) / M)
        done = low.reshape(n, M).max(1) <= (j + 1) / M
        live = live[~done[doc]]
    with np.errstate(divide="ignore"):
        x = -np.log1p(-low) / RATE
        k = np.floor(1 - np.log(x) / np.log(BASE))
    return np.clip(k, 0, TOP).astype(np.uint16).reshape(n, M)


def merge(one: np.ndarray, other: np.ndarray) -> np.ndarray:
    """Registers of the union."""
    return np.maximum(one, other)


def likeliest_jaccard(more: np.ndarray, less: np.ndarray, same: np.ndarray, n_one: np.ndarray, n_other: np.ndarray) -> np.ndarray:
    """The similarity under which the counts of larger, smaller and equal registers are likeliest, row by row."""
    u = n_one / (n_one + n_other)
    v = 1 - u
    shrink, log_b = (BASE - 1) / BASE, np.log(BASE)

    def share(x):
        return np.clip(-np.log1p(-np.clip(x, 0, 1) * shrink) / log_b, 1e-12, 1 - 1e-12)

    def fit(j):
        a, b = share(u - v * j), share(v - u * j)
        return more * np.log(a) + less * np.log(b) + same * np.log(np.maximum(1 - a - b, 1e-12))

    lo, hi = np.zeros(len(u)), np.minimum(u / v, v / u)
    for _ in range(30):
        third = (hi - lo) / 3
        left = fit(lo + third) < fit(hi - third)
        lo, hi = np.where(left, lo + third, lo), np.where(left, hi, hi - third)
    return (lo + hi) / 2


def estimate(one: np.ndarray, other: np.ndarray, n_one: np.ndarray, n_other: np.ndarray) -> np.ndarray:
    """``likeliest_jaccard`` of rows of registers."""
    more, less = (one > other).sum(1), (one < other).sum(1)
    return likeliest_jaccard(more, less, one.shape[1] - more - less, n_one, n_other)


def band_rows(threshold: float, miss: float = 1e-6) -> int:
    """The most registers a band may have if pairs at the threshold meet in no band with probability ``miss`` at most."""
    for rows in range(16, 1, -1):
        if (1 - threshold**rows) ** (M // rows) <= miss:
            return rows
    return 1


def first_common_band(one: np.ndarray, other: np.ndarray, rows: int) -> np.ndarray:
    """The first band in which rows of registers agree (0 if in none)."""
    bands = M // rows
    return (one[:, : bands * rows] == other[:, : bands * rows]).reshape(len(one), bands, rows).all(2).argmax(1)
