"""Series from tables and files: ordered, dense positions without a one-task sort."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T


@dataclass(frozen=True)
class SeriesSpec:
    """How rows become points.

    ``order_by`` must order the rows of a series totally.  ``bucket`` divides the order into ranges
    (rows of smaller buckets come first); by default days of a timestamp, or runs of 65,536 of a number.
    """

    order_by: list[str]
    value: object
    keys: list[str] = field(default_factory=list)
    name: str = "all"
    nulls: str = "error"  # error, drop, forward_fill, linear
    bucket: Column | None = None


def from_table(spark: SparkSession, path: str, spec: SeriesSpec) -> DataFrame:
    return with_position(spark.read.parquet(path), spec)


def _bucket(df: DataFrame, spec: SeriesSpec) -> Column:
    if spec.bucket is not None:
        return spec.bucket
    kind = df.schema[spec.order_by[0]].dataType
    lead = F.col(spec.order_by[0])
    if isinstance(kind, (T.TimestampType, T.TimestampNTZType, T.DateType)):
        return F.date_trunc("day", lead)
    return F.floor(lead / 65536) if isinstance(kind, T.NumericType) else F.lit(0)


def with_position(df: DataFrame, spec: SeriesSpec) -> DataFrame:
    """series_id, pos, x.  Rows are numbered inside buckets; running sums of bucket counts place the buckets.

    The window over buckets sees one row for each bucket, so no task sorts a series.  Two rows of a series with equal order keys are an
    error, found by the window that numbers them, as their order would be left to chance.
    """
    value = F.col(spec.value) if isinstance(spec.value, str) else spec.value
    series = F.concat_ws("|", *[F.col(k).cast("string") for k in spec.keys]) if spec.keys else F.lit(spec.name)
    points = df.select(series.alias("series_id"), _bucket(df, spec).alias("_b"), *[F.col(c).alias(f"_o{i}") for i, c in enumerate(spec.order_by)], value.cast("double").alias("x"))
    order = [F.col(f"_o{i}") for i in range(len(spec.order_by))]
    bad = F.col("x").isNull() | F.isnan("x") | (F.abs("x") == float("inf"))
    if spec.nulls == "drop":
        points = points.where(~bad)
    inside = Window.partitionBy("series_id", "_b").orderBy(*order)
    keys = F.struct(*order)
    twice = F.raise_error(F.lit("two rows of a series have equal order keys")).cast("int")
    numbered = points.withColumn("_n", F.when(F.lag(keys).over(inside) == keys, twice).otherwise(F.row_number().over(inside)))
    counts = points.groupBy("series_id", "_b").agg(F.count("*").alias("_c"))
    before = Window.partitionBy("series_id").orderBy("_b").rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.select("series_id", "_b", F.coalesce(F.sum("_c").over(before), F.lit(0)).alias("_before"))
    same = [numbered.series_id == offsets.series_id, numbered._b.eqNullSafe(offsets._b)]
    placed = numbered.join(offsets, same).select(numbered.series_id, (F.col("_before") + F.col("_n")).cast("long").alias("pos"), "x")
    if spec.nulls == "error":
        # positions carry the check too, so that it holds where x isn't read
        wrong = F.raise_error(F.lit("a series holds only finite numbers"))
        return placed.select("series_id", F.when(bad, wrong.cast("long")).otherwise(F.col("pos")).alias("pos"), F.when(bad, wrong.cast("double")).otherwise(F.col("x")).alias("x"))
    return fill(placed, spec.nulls) if spec.nulls in ("forward_fill", "linear") else placed


def fill(points: DataFrame, how: str, run: int = 65536) -> DataFrame:
    """Fills null and NaN values from the last value before, or on the line between neighbours.

    Values are carried inside runs of positions; the last value of earlier runs comes from a window over one
    row for each run.  Points before the first value (or, for a line, after the last) take the nearest value.
    """
    x = F.when(F.isnan("x"), None).otherwise(F.col("x"))
    rows = points.select("series_id", "pos", x.alias("x"), F.expr(f"(pos - 1) div {run}").alias("_r"))
    seen = F.when(F.col("x").isNotNull(), F.struct("pos", "x"))
    ends = rows.groupBy("series_id", "_r").agg(F.max(seen).alias("_max"), F.min(seen).alias("_min"))
    up, down = Window.partitionBy("series_id").orderBy("_r"), Window.partitionBy("series_id").orderBy(F.desc("_r"))
    ends = ends.select("series_id", "_r", F.last("_max", True).over(up.rowsBetween(Window.unboundedPreceding, -1)).alias("_prior"), F.last("_min", True).over(down.rowsBetween(Window.unboundedPreceding, -1)).alias("_next"))
    own = Window.partitionBy("series_id", "_r")
    rows = rows.join(ends, ["series_id", "_r"])
    rows = rows.withColumn("a", F.coalesce(F.last(seen, True).over(own.orderBy("pos")), "_prior")).withColumn("b", F.coalesce(F.last(seen, True).over(own.orderBy(F.desc("pos"))), "_next"))
    line = F.when(F.col("a.pos") == F.col("b.pos"), F.col("a.x")).otherwise(F.col("a.x") + (F.col("b.x") - F.col("a.x")) * (F.col("pos") - F.col("a.pos")) / (F.col("b.pos") - F.col("a.pos")))
    value = line if how == "linear" else F.col("a.x")
    return rows.select("series_id", "pos", F.coalesce(value, "a.x", "b.x").alias("x"))


def prefix_sum(points: DataFrame, step: Column, run: int = 65536) -> DataFrame:
    """Running sums of an exact (integer or decimal) step: inside runs, plus the totals of earlier runs."""
    rows = points.select("series_id", "pos", step.alias("_s"), F.expr(f"(pos - 1) div {run}").alias("_r"))
    totals = rows.groupBy("series_id", "_r").agg(F.sum("_s").alias("_t"))
    before = Window.partitionBy("series_id").orderBy("_r").rowsBetween(Window.unboundedPreceding, -1)
    totals = totals.select("series_id", "_r", F.coalesce(F.sum("_t").over(before), F.lit(0)).alias("_before"))
    inside = Window.partitionBy("series_id", "_r").orderBy("pos").rowsBetween(Window.unboundedPreceding, 0)
    return rows.withColumn("_in", F.sum("_s").over(inside)).join(totals, ["series_id", "_r"]).select("series_id", "pos", (F.col("_in") + F.col("_before")).alias("total"))


def moving_mean(points: DataFrame, k: int, scale: int = 100, run: int = 65536) -> DataFrame:
    """Mean of the last k points, from differences of exact running sums; starts at the k-th point."""
    sums = prefix_sum(points, F.round(F.col("x") * scale).cast("long"), run)
    earlier = sums.select("series_id", (F.col("pos") + k).alias("pos"), F.col("total").alias("_old"))
    got = sums.where(F.col("pos") >= k).join(earlier, ["series_id", "pos"], "left")
    return got.select("series_id", (F.col("pos") - k + 1).alias("pos"), ((F.col("total") - F.coalesce("_old", F.lit(0))) / F.lit(float(k * scale))).alias("x"))


def calendar(daily: DataFrame, gaps: str = "ignore") -> DataFrame:
    """day, x with a row for each day of the range: absent days are left out, zero, or the last value before."""
    if gaps == "ignore":
        return daily
    ends = daily.agg(F.min("day").alias("a"), F.max("day").alias("b")).where("a is not null")
    days = ends.select(F.explode(F.sequence("a", "b", F.expr("interval 1 day"))).alias("day"))
    full = days.join(daily, "day", "left")
    if gaps == "zero":
        return full.withColumn("x", F.coalesce("x", F.lit(0.0)))
    points = with_position(full.withColumn("x", F.coalesce("x", F.lit(float("nan")))).withColumn("_day", F.col("day")), SeriesSpec(["day"], F.col("x"), nulls="forward_fill", bucket=F.date_trunc("year", F.col("day"))))
    first = daily.agg(F.min("day").alias("a"))
    return points.join(first).select(F.expr("date_add(a, cast(pos - 1 as int))").alias("day"), "x")


def walk(spark: SparkSession, points: int, seed: int = 1, run: int = 65536) -> DataFrame:
    """A seeded random walk of any length: steps from hashes of positions, summed run by run."""
    ids = spark.range(1, points + 1).select(F.lit("SYN").alias("series_id"), F.col("id").alias("pos"))
    step = F.pmod(F.xxhash64(F.lit(seed), F.col("pos")), F.lit(2001)) - 1000
    return prefix_sum(ids, step.cast("long"), run).select("series_id", "pos", (F.col("total") / 1000.0).alias("x"))


def read_values(spark: SparkSession, path: str, kind: str, name: str = "file") -> DataFrame:
    """A file of one value a line (csv or text: index,value or value; json: {"pos":..., "x":...})."""
    if kind == "json":
        rows = spark.read.schema("pos long, x double").json(path)
    elif kind == "csv":
        rows = spark.read.schema("pos long, x double").csv(path)
    elif kind == "text":
        # lines carry no number of their own: byte order inside a file is order of monotonically rising ids
        rows = spark.read.text(path).select(F.monotonically_increasing_id().alias("pos"), F.trim("value").cast("double").alias("x"))
        return with_position(rows, SeriesSpec(["pos"], "x", name=name, bucket=F.shiftright("pos", 33)))
    else:
        raise ValueError(f"unknown kind {kind}")
    return with_position(rows, SeriesSpec(["pos"], "x", name=name))
