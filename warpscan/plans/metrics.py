"""Measures over stage counts and results."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Stages that say where a window ended; other rows of the statistics count events.
ENDS = ("block", "endpoints", "envelope", "swapped", "requeue_pruned", "exact")


def timed(fn):
    """(result, wall seconds) of fn()."""
    t = time.perf_counter()
    out = fn()
    return out, time.perf_counter() - t


def run_timed(df: DataFrame) -> float:
    """Seconds to compute all rows of df without keeping them."""
    return timed(lambda: df.write.format("noop").mode("overwrite").save())[1]


def speedup(reference: float, seconds: float) -> float:
    return reference / seconds


def efficiency(reference: float, seconds: float, parts: int) -> float:
    return reference / seconds / parts


def exact(matches: DataFrame, reference: DataFrame, tolerance: float = 1e-9) -> DataFrame:
    """query_id, distance, reference, exact: whether a search found the reference's distance."""
    both = matches.select("query_id", "distance").join(reference.select("query_id", F.col("distance").alias("reference")), "query_id", "full_outer")
    near = F.abs(F.col("distance") - F.col("reference")) <= tolerance * (1 + F.abs("reference"))
    return both.withColumn("exact", F.coalesce(near, F.lit(False)))


def overlap(total: int, n: int, parts: int) -> float:
    """Share of points that are read twice: parts - 1 overlaps of n - 1 points."""
    return (parts - 1) * (n - 1) / total


def by_stage(stats: DataFrame, *keys: str) -> DataFrame:
    return stats.groupBy(*keys, "stage").agg(F.sum("windows").cast("long").alias("windows"))


def unpruned_share(stats: DataFrame, *keys: str) -> DataFrame:
    """Windows that reached the exact distance, of all windows."""
    ends = stats.where(F.col("stage").isin(*ENDS))
    return ends.groupBy(*keys).agg(F.sum(F.when(F.col("stage") == "exact", F.col("windows")).otherwise(0)).cast("long").alias("exact"), F.sum("windows").cast("long").alias("all_windows")).withColumn("unpruned_share", F.round(F.col("exact") / F.col("all_windows"), 6))


def queue_stats(stats: DataFrame) -> DataFrame:
    """Queued candidates, flushes, batches by what became of them, and windows that the pruner had to finish itself."""
    return by_stage(stats.where(F.col("stage").isin("queued", "flushes", "inline", "requeue_pruned", "inline_batches", "spilled_batches", "waits")), "method", "query_id").where("windows > 0")


#: Numbers of a query's length that a candidate brings besides its start and bound.
PAYLOAD = {"ref": 0, "contrib": 1, "points": 2}


def transfer_bytes(stats: DataFrame, n: int, payload: str = "points") -> DataFrame:
    """Bytes of candidates that move: a start and a bound, and by payload the bound's parts and the points."""
    each = 16 + 8 * n * PAYLOAD[payload]
    return stats.where("stage = 'queued'").groupBy("query_id").agg((F.sum("windows") * each).cast("long").alias("bytes"))


def intensity(stats: DataFrame, n: int, r: int, points: int, payload: str = "contrib") -> DataFrame:
    """Estimated operations for each byte moved: 4 a cell of the program, 3 a term of an envelope bound, 5 of the end points."""
    cells = sum(min(n, i + r + 1) - max(0, i - r) for i in range(n))
    w = {s: F.coalesce(F.sum(F.when(F.col("stage") == s, F.col("windows"))), F.lit(0)) for s in ENDS}
    after_ends = w["envelope"] + w["swapped"] + w["exact"]
    flop = 5 * (w["endpoints"] + after_ends) + 3 * n * after_ends + 3 * n * (w["swapped"] + w["exact"]) + 4 * cells * w["exact"]
    queued = F.coalesce(F.sum(F.when(F.col("stage") == "queued", F.col("windows"))), F.lit(0))
    moved = F.lit(8 * points) + queued * (16 if payload == "ref" else 16 + 8 * n)
    return stats.groupBy("query_id").agg(flop.cast("long").alias("operations"), moved.cast("long").alias("bytes")).withColumn("intensity", F.round(F.col("operations") / F.col("bytes"), 6))


def staleness_waste(stats: DataFrame, ideal: DataFrame) -> DataFrame:
    """Exact distances beyond those that the final threshold would have asked for."""
    def need(df, name):
        return df.where("stage = 'exact'").groupBy("query_id").agg(F.sum("windows").cast("long").alias(name))

    return need(stats, "exact").join(need(ideal, "ideal"), "query_id").withColumn("waste", F.col("exact") - F.col("ideal"))


def tightness(bounds: DataFrame, distance: str, *lbs: str) -> DataFrame:
    """Mean of bound / distance over windows at a distance above 0."""
    return bounds.where(F.col(distance) > 0).agg(*[F.round(F.avg(F.col(c) / F.col(distance)), 6).alias(c) for c in lbs])
