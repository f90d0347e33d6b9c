"""Connected components by alternating star contractions, all in DataFrame operations."""

from __future__ import annotations

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from .scratch import Scratch


def components(edges: DataFrame, scratch: Scratch, name: str = "cc", most_rounds: int = 60) -> DataFrame:
    """(node, root) for every node that an edge (a, b) touches; root is the smallest node that it reaches.

    Each round hangs larger neighbours of a node, then its smaller ones, on its smallest
    neighbour; the number of rounds grows with the logarithm of a component's width.  Edges
    are written once a round.  Nulls and loops are dropped.
    """
    now = edges.select(F.greatest("a", "b").alias("hi"), F.least("a", "b").alias("lo")).where("hi > lo").distinct()
    now = scratch.keep(f"{name}_0", now)
    mark = None
    for i in range(1, most_rounds + 1):
        both = now.select(F.col("hi").alias("u"), F.col("lo").alias("v")).unionByName(now.select(F.col("lo").alias("u"), F.col("hi").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(least, "u").where("v > u").select(F.col("v").alias("hi"), F.col("m").alias("lo")).distinct()
        least = large.groupBy("hi").agg(F.min("lo").alias("m"))
        hung = large.join(least, "hi")
        small = hung.select(F.explode(F.array(F.struct("hi", F.col("m").alias("lo")), F.struct(F.col("lo").alias("hi"), F.col("m").alias("lo")))).alias("e")).select("e.hi", "e.lo").where("hi > lo").distinct()
        seen = Observation()  # counted while the edges are written
        now = scratch.keep(f"{name}_{i}", small.observe(seen, F.count(F.lit(1)).alias("n"), F.sum(F.xxhash64("hi", "lo").cast("decimal(38,0)")).alias("h")))
        scratch.drop(f"{name}_{i - 1}")
        new = (seen.get["n"], seen.get["h"])
        if new == mark or not new[0]:
            break
        mark = new
    else:
        raise RuntimeError("components did not settle")
    roots = now.select(F.col("lo").alias("node"), F.col("lo").alias("root"))
    return now.select(F.col("hi").alias("node"), F.col("lo").alias("root")).unionByName(roots).distinct()
