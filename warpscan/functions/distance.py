"""Distances of two array columns: native expressions, and Arrow functions where paths are wanted."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column
from pyspark.sql import functions as F

from . import kernels

INF = float("inf")


def _cost(x: Column, y: Column, cost: str) -> Column:
    return F.abs(x - y) if cost == "abs" else (x - y) * (x - y)


def warp(x: Column, y: Column, cost: str = "abs", band: int | None = None, root: bool = False) -> Column:
    """Warping distance as nested native aggregates: rows over x, cells over y.  Lengths may differ.

    Null arrays give null; an empty array is at distance 0 from an empty one and infinitely far from others.
    """
    x, y = x.cast("array<double>"), y.cast("array<double>")
    m = F.size(y)
    reach = None if band is None else F.greatest(F.lit(int(band)), F.abs(F.size(x) - m))

    def row(state: Column, v: Column) -> Column:
        prev, i = state["row"], state["i"]

        def cell(acc: Column, j: Column) -> Column:
            free = _cost(v, F.get(y, j), cost)
            if reach is not None:
                free = F.when(F.abs(j - i) <= reach, free).otherwise(F.lit(INF))
            return F.array_append(acc, free + F.least(F.get(prev, j + 1), F.element_at(acc, -1), F.get(prev, j)))

        cells = F.aggregate(F.filter(F.sequence(F.lit(0), m), lambda j: j < m), F.array(F.lit(INF)), cell)
        return F.struct(cells.alias("row"), (i + 1).alias("i"))

    first = F.struct(F.concat(F.array(F.lit(0.0)), F.array_repeat(F.lit(INF), m)).alias("row"), F.lit(0).alias("i"))
    out = F.element_at(F.aggregate(x, first, row)["row"], -1)
    return F.sqrt(out) if root else out


def lockstep(x: Column, y: Column, cost: str = "abs") -> Column:
    """Sum of the costs of equal places: never below a warping distance of equal lengths."""
    return F.aggregate(F.zip_with(x.cast("array<double>"), y.cast("array<double>"), lambda a, b: _cost(a, b, cost)), F.lit(0.0), lambda s, v: s + v)


def zscore(x: Column) -> Column:
    """Mean 0 and deviation 1; a constant array gives zeros."""
    x = x.cast("array<double>")
    n = F.size(x)
    mean = F.aggregate(x, F.lit(0.0), lambda s, v: s + v) / n
    sd = F.sqrt(F.aggregate(x, F.lit(0.0), lambda s, v: s + (v - mean) * (v - mean)) / n)
    return F.transform(x, lambda v: F.when(sd > 1e-12, (v - mean) / sd).otherwise(F.lit(0.0)))


def _pairs(x: pa.Array, y: pa.Array):
    for a, b in zip(x, y, strict=True):
        yield (None, None) if not (a.is_valid and b.is_valid) else (a.values.to_numpy(zero_copy_only=False), b.values.to_numpy(zero_copy_only=False))


def path_function(cost: str = "abs", band=None):
    """An Arrow function (x, y) -> array of cells (i, j, cost) of a cheapest path."""

    @F.arrow_udf("array<struct<i:int,j:int,cost:double>>")
    def warp_path(x: pa.Array, y: pa.Array) -> pa.Array:
        kind = pa.list_(pa.struct([("i", pa.int32()), ("j", pa.int32()), ("cost", pa.float64())]))
        return pa.array([None if a is None else [{"i": i, "j": j, "cost": c} for i, j, c in kernels.warp_path(a, b, cost, band)] for a, b in _pairs(x, y)], kind)

    return warp_path


def kernel_function(cost: str = "abs", band=None, order: str = "row", norm: str = "none", abandon_at: float | None = None):
    """An Arrow function (x, y) -> distance on the engine's kernels, by rows or anti-diagonals."""

    @F.arrow_udf("double")
    def warp_distance(x: pa.Array, y: pa.Array) -> pa.Array:
        out = []
        for a, b in _pairs(x, y):
            if a is None:
                out.append(None)
                continue
            if norm == "z":
                a, b = kernels.zscore(np.asarray(a, float)), kernels.zscore(np.asarray(b, float))
            w = np.asarray(a, float)[None, :]
            b = np.asarray(b, float)
            out.append(float((kernels.warp_diagonal(w, b, cost, band) if order == "diag" else kernels.warp_batch(w, b, cost, band, abandon_at))[0]))
        return pa.array(out, pa.float64())

    return warp_distance
