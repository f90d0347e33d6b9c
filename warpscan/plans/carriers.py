"""The series that the given tables carry, and the queries sought in them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import portions
from ..sources import series as src


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def events(spark: SparkSession, d: str, key: str | None = None) -> DataFrame:
    """EV: event values in order of time; TYPE and USER: the same by a key."""
    spec = src.SeriesSpec(["ts", "event_id"], "value", [key] if key else [], "EV")
    return src.with_position(table(spark, d, "events"), spec)


def json_field(spark: SparkSession, d: str) -> DataFrame:
    """JSONK: the number k of each event's properties."""
    value = F.get_json_object("props", "$.k").cast("double")
    return src.with_position(table(spark, d, "events"), src.SeriesSpec(["ts", "event_id"], value, [], "JSONK", nulls="drop"))


def walk(spark: SparkSession, d: str) -> DataFrame:
    """WALK: running sums of event values less 50, in whole hundredths."""
    sums = src.prefix_sum(events(spark, d), F.round(F.col("x") * 100).cast("long") - 5000)
    return sums.select(F.lit("WALK").alias("series_id"), "pos", (F.col("total") / 100.0).alias("x"))


def smooth(spark: SparkSession, d: str) -> DataFrame:
    """SMOOTH: means of the last 8 event values."""
    return src.moving_mean(events(spark, d), 8).withColumn("series_id", F.lit("SMOOTH"))


def daily(df: DataFrame, day: str, amount) -> DataFrame:
    return df.groupBy(F.to_date(day).alias("day")).agg(F.sum(amount).cast("double").alias("x"))


def _by_day(rows: DataFrame, name: str) -> DataFrame:
    return src.with_position(rows, src.SeriesSpec(["day"], "x", [], name, bucket=F.date_trunc("year", F.col("day"))))


def revenue(spark: SparkSession, d: str) -> DataFrame:
    """REV: daily revenue after discount, summed as decimals."""
    amount = F.expr("cast(l_extendedprice as decimal(15,2)) * (1 - cast(l_discount as decimal(4,2)))")
    return _by_day(daily(table(spark, d, "lineitem"), "l_shipdate", amount), "REV")


def orders(spark: SparkSession, d: str, gaps: str = "ignore") -> DataFrame:
    """ORD: daily order totals; missing days by policy."""
    rows = daily(table(spark, d, "orders"), "o_orderdate", F.col("o_totalprice").cast("decimal(15,2)"))
    return _by_day(src.calendar(rows, gaps), "ORD")


def vectors(spark: SparkSession, d: str) -> DataFrame:
    """EMB: each vector as a whole series."""
    return table(spark, d, "embeddings").select(F.col("vec_id").cast("string").alias("series_id"), F.col("embedding").cast("array<double>").alias("vals"))


def size_of(points: DataFrame) -> int:
    return points.agg(F.coalesce(F.max("pos"), F.lit(0))).first()[0]


def _rows(name: str, less: int = 0):
    return lambda spark, d: max(0, table(spark, d, name).count() - less)


#: Points of a series by its rows alone, without positions: they say how large blocks are, and nothing else.
SIZES = {"WALK": _rows("events"), "EV": _rows("events"), "SMOOTH": _rows("events", 7), "REV": lambda spark, d: table(spark, d, "lineitem").select(F.to_date("l_shipdate")).distinct().count()}


def piece(points: DataFrame, first: int, n: int) -> list[float]:
    """n values from a position on; a query is small by nature."""
    rows = points.where(F.col("pos").between(first, first + n - 1)).select("pos", "x").collect()
    return [r.x for r in sorted(rows, key=lambda r: r.pos)]


def tail(points: DataFrame, n: int) -> tuple[DataFrame, list[float]]:
    """The last n points as query, and the points before them as target."""
    total = size_of(points)
    return points.where(F.col("pos") <= total - n), piece(points, total - n + 1, n)


def last_points(blocks: DataFrame, total: int, n: int) -> list[float]:
    """The last n points of a series of so many, from its blocks."""
    end, first = F.col("first_pos") + F.col("n_own") - 1, F.greatest(F.col("first_pos"), F.lit(total - n + 1))
    own = F.slice("vals", (first - F.col("first_pos") + 1).cast("int"), (end - first + 1).cast("int"))
    rows = blocks.where(end > total - n).select("first_pos", own.alias("x")).collect()
    return [x for r in sorted(rows, key=lambda r: r.first_pos) for x in r.x]


def block_points(spark: SparkSession, n: int, total: int) -> int:
    """Points of a block: a few blocks for each core, at least 2048 points."""
    return max(2048, 10 * n, min(1 << 20, -(-total // (4 * spark.sparkContext.defaultParallelism))))


def block_frame(points: DataFrame, n: int, total: int | None = None) -> DataFrame:
    """Blocks a few for each core, at least 2048 points."""
    total = size_of(points) if total is None else total
    return portions.blocks(points, n, block_points(points.sparkSession, n, total))


def windows(blocks: DataFrame, n: int) -> DataFrame:
    """series_id, block_id, start, w: every window of n points as an array, for native expressions."""
    count = F.least(F.col("n_own"), F.size("vals") - n + 1)
    each = F.transform(F.sequence(F.lit(0), count - 1), lambda i: F.struct((F.col("first_pos") + i).alias("start"), F.slice("vals", i + 1, n).alias("w")))
    return blocks.where(count > 0).select("series_id", "block_id", F.explode(each).alias("e")).select("series_id", "block_id", "e.start", "e.w")


def as_array(values: list[float]):
    return F.array(*[F.lit(float(v)) for v in values])

