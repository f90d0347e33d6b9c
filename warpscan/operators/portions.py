"""Cutting a series into overlapping pieces, so that each window lies whole in the piece that owns its start."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..schemas import BLOCK


@dataclass(frozen=True)
class Portion:
    k: int
    start: int
    length: int


def plan(total: int, n: int, parts: int) -> list[Portion]:
    """Portions that reach back n - 1 points into the one before; the last also takes the remainder.

    A start before the series is moved to 1, and a portion too short for a window is left out.
    """
    size, out = total // parts, []
    for k in range(parts):
        end = total if k == parts - 1 else (k + 1) * size
        start = max(1, k * size - n + 2) if k else 1
        if end - start + 1 >= n >= 1:
            out.append(Portion(k, start, end - start + 1))
    return out


def plan_frame(spark: SparkSession, total: int, n: int, parts: int) -> DataFrame:
    """The same as rows k, start, length, from native arithmetic."""
    size = total // parts
    end = F.when(F.col("id") == parts - 1, F.lit(total)).otherwise((F.col("id") + 1) * size)
    start = F.when(F.col("id") == 0, F.lit(1)).otherwise(F.greatest(F.lit(1), F.col("id") * size - n + 2))
    rows = spark.range(parts).select(F.col("id").alias("k"), start.cast("long").alias("start"), (end - start + 1).cast("long").alias("length"))
    return rows.where(F.col("length") >= n)


def _gather(placed: DataFrame, own) -> DataFrame:
    points = F.array_sort(F.collect_list(F.struct("pos", "x")))
    return placed.groupBy("series_id", "block_id").agg(points.alias("p"), own.cast("int").alias("n_own")).select("series_id", "block_id", F.col("p")[0]["pos"].alias("first_pos"), "n_own", F.transform("p", lambda s: s["x"]).alias("vals"))


def blocks(points: DataFrame, n_max: int, block_points: int = 1 << 20) -> DataFrame:
    """Blocks of block_points own points and the next n_max - 1: any query up to n_max uses them without a shuffle."""
    size, halo = block_points, max(0, n_max - 1)
    last = F.expr(f"(pos - 1) div {size}")
    first = F.greatest(F.lit(0).cast("long"), F.ceil((F.col("pos") - halo) / size) - 1)
    placed = points.withColumn("_own", last).withColumn("block_id", F.explode(F.sequence(first, last)))
    return _gather(placed, F.count_if(F.col("_own") == F.col("block_id")))


def ended(block_frame: DataFrame, last: int) -> DataFrame:
    """The same blocks as of a series that ends at position ``last``."""
    left = F.least(F.lit(last) - F.col("first_pos") + 1, F.size("vals")).cast("int")
    vals = F.when(F.size("vals") > left, F.slice("vals", 1, left)).otherwise(F.col("vals"))
    return block_frame.where(F.col("first_pos") <= last).withColumn("vals", vals).withColumn("n_own", F.least("n_own", left))


def dealt(block_frame: DataFrame, count: int, each: int = 4) -> DataFrame:
    """So many blocks dealt out by id, neighbours to different partitions: ``each`` to a partition, or fewer, so that every core has some."""
    parts = max(1, min(count, max(block_frame.sparkSession.sparkContext.defaultParallelism, -(-count // each))))
    return block_frame.repartitionById(parts, F.pmod(F.hash("series_id") + F.col("block_id"), F.lit(parts)).cast("int"))


def recut(block_frame: DataFrame, own: int, halo: int) -> DataFrame:
    """Blocks cut to pieces of ``own`` points and the halo after them; ids stay unique in a series."""
    pieces = F.sequence(F.lit(0), F.floor((F.col("n_own") - 1) / own).cast("int"))
    each = block_frame.where("n_own > 0").withColumn("_j", F.explode(pieces))
    at = F.col("_j") * own
    last = F.col("n_own") - at <= own
    # a block's last piece takes all that is left, as the block's windows may end there
    vals = F.when(last, F.expr(f"slice(vals, _j * {own} + 1, size(vals))")).otherwise(F.expr(f"slice(vals, _j * {own} + 1, {own + halo})"))
    new_id = F.col("block_id") * F.lit(1 << 20) + F.col("_j")
    out = each.withColumn("vals", vals).withColumn("first_pos", F.col("first_pos") + at).withColumn("n_own", F.least(F.lit(own), F.col("n_own") - at).cast("int")).withColumn("block_id", new_id)
    return out.drop("_j")


def cut(points: DataFrame, n: int, parts: int) -> DataFrame:
    """Portions of each series by the formula of ``plan``; block_id is k and all whole windows belong to it."""
    sizes = points.groupBy("series_id").agg(F.max("pos").alias("_n"))
    placed = points.join(sizes, "series_id").withColumn("_f", F.greatest(F.lit(1).cast("long"), F.expr(f"_n div {parts}")))
    low, high = F.expr("(pos - 1) div _f"), F.expr(f"(pos + {n} - 2) div _f")
    top = F.lit(parts - 1).cast("long")
    placed = placed.withColumn("block_id", F.explode(F.sequence(F.least(low, top), F.least(high, top))))
    return _gather(placed.select("series_id", "block_id", "pos", "x"), F.count(F.lit(1)))


def store(block_frame: DataFrame, path: str, files: int = 8) -> None:
    """Writes blocks with their least and largest values, ordered by series, so that readers skip by either."""
    rows = block_frame.withColumn("lo", F.array_min("vals")).withColumn("hi", F.array_max("vals"))
    rows.repartition(files, "series_id", "block_id").sortWithinPartitions("series_id", "block_id").write.mode("overwrite").parquet(path)


def load(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(BLOCK + ", lo double, hi double").parquet(path)
