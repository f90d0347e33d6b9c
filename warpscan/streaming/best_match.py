"""Best match over series that keep growing.

State of a series: its last n - 1 points, position, closest window so far, and a buffer of points that the
watermark hasn't passed.  When it passes them they are appended in order of (time, tie) and only the
windows that they complete are searched, so any split of the input into batches gives the batch answer.
Points older than what was already appended are counted, not lost in silence.
"""

from __future__ import annotations

from collections.abc import Iterator
from contextlib import contextmanager

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor

from ..functions import kernels as k
from ..operators.cascade import Cascade, exact

OUTPUT = "series_id string, query_id string, start long, distance double, points long, late long"
ROCKS = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"


class Matcher:
    """The search itself, free of Spark: feed ordered values, get the closest window so far."""

    def __init__(self, plan: k.Plan, tail=(), pos: int = 0, best: float = np.inf, start: int = 0, cascade: Cascade | None = None):
        self.plan, self.tail, self.pos, self.best, self.start = plan, np.asarray(tail, float), pos, best, start
        self.cascade = cascade or Cascade()

    def feed(self, values) -> bool:
        """Whether a closer window came up; of equal ones the first counts."""
        vals = np.concatenate([self.tail, np.asarray(values, float)])
        first = self.pos - len(self.tail) + 1
        self.pos += len(values)
        windows = k.Windows.of(vals, self.plan.n, len(vals), self.plan.norm)
        better = False
        for a in range(0, windows.count, 2400):
            at, _, parts, side, _ = self.cascade.run(windows, self.plan, a, min(a + 2400, windows.count), self.best)
            d = exact(windows, self.plan, at, self.best, parts, side)
            if len(d) and d.min() < self.best:
                self.best, self.start, better = float(d.min()), int(first + at[int(np.argmin(d))]), True
        self.tail = vals[max(0, len(vals) - self.plan.n + 1) :] if self.plan.n > 1 else vals[:0]
        return better


#: Before the first point; and the least waiting time of a series where none waits.
_NEVER, _NONE = -(1 << 62), 1 << 62


class _Processor(StatefulProcessor):
    def __init__(self, plan: k.Plan):
        self.plan = plan

    def init(self, handle) -> None:
        self.handle = handle
        self.kept = handle.getValueState("kept", "tail array<double>, pos long, best double, start long, last_us long, last_tie long, late long, low long")
        # points that wait, as arrays of one call each
        self.waiting = handle.getListState("waiting", "us array<long>, tie array<long>, x array<double>")

    def _state(self):
        if self.kept.exists():
            tail, pos, best, start, last, tie, late, low = self.kept.get()
            return Matcher(self.plan, tail, pos, best, start), (last, tie), late, low
        return Matcher(self.plan), (_NEVER, 0), 0, _NONE

    def _save(self, m: Matcher, last, late: int, low: int) -> None:
        self.kept.update(([float(v) for v in m.tail], int(m.pos), float(m.best), int(m.start), int(last[0]), int(last[1]), int(late), int(low)))

    def _row(self, key, m: Matcher, late: int) -> pd.DataFrame:
        return pd.DataFrame({"series_id": [key[0]], "query_id": [self.plan.query_id], "start": [m.start], "distance": [m.best], "points": [m.pos], "late": [late]})

    def handleInputRows(self, key, rows, timerValues) -> Iterator[pd.DataFrame]:
        m, last, late, low = self._state()
        for part in rows:
            us, tie, x = (part[c].to_numpy() for c in ("us", "tie", "x"))
            old = (us < last[0]) | ((us == last[0]) & (tie <= last[1]))
            late += int(old.sum())
            us, tie, x = us[~old], tie[~old], x[~old]
            if len(us):
                self.waiting.appendValue((us.tolist(), tie.tolist(), x.tolist()))
                low = min(low, int(us.min()))
                for at in {int(us.min()), int(us.max())}:
                    self.handle.registerTimer(-(-at // 1000))
        self._save(m, last, late, low)
        yield from self._advance(key, timerValues)

    def handleExpiredTimer(self, key, timerValues, expiredTimerInfo) -> Iterator[pd.DataFrame]:
        yield from self._advance(key, timerValues)

    def _advance(self, key, timerValues) -> Iterator[pd.DataFrame]:
        mark = timerValues.getCurrentWatermarkInMs() * 1000
        m, last, late, low = self._state()
        if low > mark:
            return
        us, tie, x = (np.concatenate([np.asarray(part[i]) for part in parts]) for parts in [list(self.waiting.get())] for i in range(3))
        ready = us <= mark
        rest = ~ready
        if rest.any():
            self.waiting.put([(us[rest].tolist(), tie[rest].tolist(), x[rest].tolist())])
        else:
            self.waiting.clear()
        us, tie, x, low = us[ready], tie[ready], x[ready], int(us[rest].min()) if rest.any() else _NONE
        order = np.lexsort((tie, us))
        m.feed(x[order])
        self._save(m, (us[order[-1]], tie[order[-1]]), late, low)
        yield self._row(key, m, late)

    def close(self) -> None:
        pass


def best_match_stream(points: DataFrame, plan: k.Plan, delay: str = "0 seconds") -> DataFrame:
    """A row for each series whenever points were appended to it: the closest window so far.

    ``points`` is a stream of (series_id, ts timestamp, tie, x).
    """
    stream = points.select("series_id", F.col("ts").cast("timestamp").alias("ts"), F.col("tie").cast("long").alias("tie"), F.col("x").cast("double").alias("x")).withWatermark("ts", delay)
    stream = stream.withColumn("us", F.unix_micros("ts"))
    return stream.groupBy("series_id").transformWithStateInPandas(statefulProcessor=_Processor(plan), outputStructType=OUTPUT, outputMode="Update", timeMode="EventTime")


def event_stream(spark, sf_dir: str, key: str = "user_id", files_per_trigger: int = 1) -> DataFrame:
    """The events table as a file stream."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    raw = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").option("maxFilesPerTrigger", files_per_trigger).parquet(sf_dir)
    return raw.select(F.col(key).cast("string").alias("series_id"), "ts", F.col("event_id").alias("tie"), F.col("value").alias("x"))


@contextmanager
def _rocks(spark):
    """Streams that start inside keep their state outside the executors' heap."""
    key = "spark.sql.streaming.stateStore.providerClass"
    before = spark.conf.get(key)
    spark.conf.set(key, ROCKS)
    try:
        yield
    finally:
        spark.conf.set(key, before)


def run_to_end(stream: DataFrame, name: str) -> DataFrame:
    """Runs a stream over all that is there and returns the last row of each series (a small table in memory)."""
    spark = stream.sparkSession
    with _rocks(spark):
        running = stream.writeStream.format("memory").queryName(name).outputMode("update").trigger(availableNow=True).start()
        running.awaitTermination()
    return spark.table(name).groupBy("series_id", "query_id").agg(F.max_by(F.struct("start", "distance", "points", "late"), "points").alias("r")).select("series_id", "query_id", "r.*")


def count_batches(stream: DataFrame, name: str) -> dict[int, int]:
    """Runs a stream over all that is there; the number of rows by batch, so that one that is done again counts once.  No row comes to the driver."""
    counts: dict[int, int] = {}

    def count(batch: DataFrame, number: int) -> None:
        counts[number] = batch.count()

    with _rocks(stream.sparkSession):
        stream.writeStream.foreachBatch(count).queryName(name).outputMode("append").trigger(availableNow=True).start().awaitTermination()
    return counts
