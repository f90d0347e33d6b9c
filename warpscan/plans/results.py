"""Matches back to points, times and other tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def points_of(matches: DataFrame, points: DataFrame, bucket: int = 4096) -> DataFrame:
    """query_id, rank, series_id, j, pos, x of matched windows: an equal join on buckets of positions, then the exact range."""
    last = F.col("start") + F.col("length") - 1
    wanted = matches.select("query_id", "rank", "series_id", "start", last.alias("stop"), F.explode(F.sequence(F.expr(f"start div {bucket}"), F.floor(last / bucket))).alias("_b"))
    have = points.withColumn("_b", F.expr(f"pos div {bucket}"))
    return have.join(wanted, ["series_id", "_b"]).where("pos between start and stop").select("query_id", "rank", "series_id", (F.col("pos") - F.col("start") + 1).alias("j"), "pos", "x")


def attach_time(matches: DataFrame, times: DataFrame) -> DataFrame:
    """Adds from_ts and to_ts from (series_id, pos, ts)."""
    a = times.select("series_id", F.col("pos").alias("start"), F.col("ts").alias("from_ts"))
    b = times.select("series_id", F.col("pos").alias("_stop"), F.col("ts").alias("to_ts"))
    return matches.withColumn("_stop", F.col("start") + F.col("length") - 1).join(a, ["series_id", "start"], "left").join(b, ["series_id", "_stop"], "left").drop("_stop")


def as_of(left: DataFrame, right: DataFrame, at: str, payload: list[str], keys: list[str] | None = None) -> DataFrame:
    """For each row of left, the last row of right at or before its time: one union and one window, no range join.

    Without keys, days are the groups, and the last row of earlier days is carried by a window over one row a day.
    """
    keys = keys or []
    side = F.struct(*payload)
    day = F.date_trunc("day", F.col(at))
    both = left.select(*keys, at, F.lit(1).alias("_side"), F.struct(*left.columns).alias("_row"), F.lit(None).cast(right.select(side.alias("s")).schema["s"].dataType).alias("_pay"))
    both = both.unionByName(right.select(*keys, at, F.lit(0).alias("_side"), F.lit(None).cast(both.schema["_row"].dataType).alias("_row"), side.alias("_pay"))).withColumn("_day", day)
    order = [F.col(at), F.col("_side"), *[F.col(f"_pay.{p}") for p in payload]]
    own = F.last("_pay", True).over(Window.partitionBy(*keys, "_day").orderBy(*order).rowsBetween(Window.unboundedPreceding, 0))
    per_day = both.where("_side = 0").groupBy(*keys, "_day").agg(F.max(F.struct(F.col(at).alias("t"), F.col("_pay").alias("p"))).alias("e"))
    days = both.select(*keys, "_day").distinct().join(per_day, [*keys, "_day"], "left")
    carry = F.last("e", True).over(Window.partitionBy(*keys).orderBy("_day").rowsBetween(Window.unboundedPreceding, -1)) if keys else F.last("e", True).over(Window.orderBy("_day").rowsBetween(Window.unboundedPreceding, -1))
    days = days.withColumn("_prior", carry["p"]).drop("e")
    out = both.withColumn("_own", own).where("_side = 1").join(days, [*keys, "_day"], "left")
    return out.withColumn("_p", F.coalesce("_own", "_prior")).select("_row.*", *[F.col(f"_p.{p}").alias(p) for p in payload])


def overlapping(one: DataFrame, other: DataFrame, bucket: int = 4096) -> DataFrame:
    """Pairs of matches of two frames that share points: joined by buckets of positions, each pair once."""
    def spread(df: DataFrame, tag: str) -> DataFrame:
        last = F.col("start") + F.col("length") - 1
        return df.select("series_id", F.col("query_id").alias(f"query_{tag}"), F.col("start").alias(f"start_{tag}"), last.alias(f"stop_{tag}"), F.explode(F.sequence(F.expr(f"start div {bucket}"), F.floor(last / bucket))).alias("_b"))

    both = spread(one, "a").join(spread(other, "b"), ["series_id", "_b"]).where("start_a <= stop_b and start_b <= stop_a")
    return both.where(F.col("_b") == F.expr(f"greatest(start_a, start_b) div {bucket}")).drop("_b")
