"""The engine's functions under SQL names."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql.functions import pandas_udf, udtf

from ..operators import portions as cutting
from . import kernels
from .distance import kernel_function, path_function


@udtf(returnType="k int, start bigint, length bigint")
class Portions:
    """portions(total, n, parts): the overlapping portions of a series."""

    def eval(self, total: int, n: int, parts: int):
        for p in cutting.plan(total, n, parts):
            yield p.k, p.start, p.length


@udtf(returnType="i int, j int, cost double")
class WarpPath:
    """warp_path_rows(x, y): the cells of a cheapest path."""

    def eval(self, x: list, y: list):
        yield from kernels.warp_path(x, y)


@udtf(returnType="series_id string, start bigint, distance double")
class BestMatch:
    """best_match(query => ..., points => TABLE(series) PARTITION BY series_id ORDER BY pos): one series goes to one task.

    For series of cluster size use ``operators.search``, which cuts them.
    """

    def __init__(self):
        self.values, self.series, self.query = [], None, None

    def eval(self, points, query: list):
        self.series, self.query = points["series_id"], query
        self.values.append(points["x"])

    def terminate(self):
        if self.query is None or len(self.values) < len(self.query) or not self.query:
            return
        w = np.lib.stride_tricks.sliding_window_view(np.array(self.values, float), len(self.query))
        d = kernels.warp_batch(w, np.array(self.query, float))
        i = int(np.argmin(d))
        yield self.series, i + 1, float(d[i])


#: closest_of(collect_list(struct(distance, series_id, start))): the first in the order of matches.
_CLOSEST = "CREATE OR REPLACE TEMPORARY FUNCTION closest_of(m ARRAY<STRUCT<distance: DOUBLE, series_id: STRING, start: BIGINT>>) RETURNS STRUCT<distance: DOUBLE, series_id: STRING, start: BIGINT> RETURN array_min(m)"


def _envelope_lb(r: int):
    def bound(x: pd.Series, q: pd.Series) -> pd.Series:
        out = []
        for a, b in zip(x, q, strict=True):
            lower, upper = kernels.envelope(np.asarray(b, float), r)
            out.append(float(kernels.outside(np.asarray(a, float), lower, upper, "abs").sum()))
        return pd.Series(out, dtype=float)

    return pandas_udf(bound, "double")


def register(spark: SparkSession, r: int = 2) -> None:
    """warp_distance, warp_path, lb_envelope (of half-width r), portions, warp_path_rows, best_match and closest_of."""
    spark.udf.register("warp_distance", kernel_function())
    spark.udf.register("warp_path", path_function())
    spark.udf.register("lb_envelope", _envelope_lb(r))
    spark.udtf.register("portions", Portions)
    spark.udtf.register("warp_path_rows", WarpPath)
    spark.udtf.register("best_match", BestMatch)
    spark.sql(_CLOSEST)
