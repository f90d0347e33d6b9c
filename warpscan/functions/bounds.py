"""Lower bounds as native expressions over array columns of equal length."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from .distance import _cost


def envelope(q: Column, r: int) -> Column:
    """Struct lower, upper: least and largest value within r places."""
    q = q.cast("array<double>")

    def around(i: Column) -> Column:
        a = F.greatest(F.lit(1), i + 1 - r)
        return F.slice(q, a, i + 2 + r - a)

    return F.struct(F.transform(q, lambda _, i: F.array_min(around(i))).alias("lower"), F.transform(q, lambda _, i: F.array_max(around(i))).alias("upper"))


def endpoints(x: Column, q: Column, cost: str = "abs") -> Column:
    """Cost of the first pair and of the last pair (of one point: once)."""
    first = _cost(F.get(x, F.lit(0)), F.get(q, F.lit(0)), cost)
    return F.when(F.size(x) == 1, first).otherwise(first + _cost(F.element_at(x, -1), F.element_at(q, -1), cost))


def envelope_parts(x: Column, env: Column, cost: str = "abs") -> Column:
    """By position, the cost of the gap between x and an envelope."""
    gap = F.transform(x, lambda v, i: F.greatest(F.get(env["lower"], i) - v, v - F.get(env["upper"], i), F.lit(0.0)))
    return gap if cost == "abs" else F.transform(gap, lambda g: g * g)


def total(parts: Column) -> Column:
    return F.aggregate(parts, F.lit(0.0), lambda s, v: s + v)


def envelope_lb(x: Column, q: Column, r: int, cost: str = "abs") -> Column:
    """Window against the query's envelope."""
    return total(envelope_parts(x, envelope(q, r), cost))


def envelope_lb_swapped(x: Column, q: Column, r: int, cost: str = "abs") -> Column:
    """Query against the window's own envelope."""
    return total(envelope_parts(q, envelope(x, r), cost))


def tightest(x: Column, q: Column, r: int, cost: str = "abs") -> Column:
    return F.greatest(envelope_lb(x, q, r, cost), envelope_lb_swapped(x, q, r, cost))


def block_lb(lo: Column, hi: Column, q: Column, cost: str = "abs") -> Column:
    """Bound for all windows whose values lie in [lo, hi]."""
    gap = F.transform(q, lambda v: F.greatest(lo - v, v - hi, F.lit(0.0)))
    return total(gap if cost == "abs" else F.transform(gap, lambda g: g * g))


def verdict(bounds: list[tuple[str, Column]], bsf: Column) -> Column:
    """The cascade as one expression: the name of the first bound that exceeds bsf, else 'survivor'."""
    out = F.lit("survivor")
    for name, lb in reversed(bounds):
        out = F.when(lb > bsf * (1 + 1e-9) + 1e-12, F.lit(name)).otherwise(out)
    return out
