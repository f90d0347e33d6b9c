"""Peaks and scaled runtimes."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Fixed values, in GFLOPS: the host and many-core processors, the earlier GPU and FPGA, and newer ones they are scaled to.
PEAKS = {"host": 371.0, "coprocessor": 1076.0, "gpu": 77.8, "fpga": 65.0, "gpu_newer": 1430.0, "fpga_newer": 990.0}
#: Fixed value: the total that was published, cut after two digits of TFLOPS.
PEAK_TOTAL_PUBLISHED = 1440.0


def peak_total(*parts: str) -> float:
    return sum(PEAKS[p] for p in parts or ("host", "coprocessor"))


def peak_totals(parts: DataFrame, node: Column, peak: Column) -> DataFrame:
    """node, gflops, published: the peaks of each node's parts together, and that cut after two digits of TFLOPS."""
    total = parts.groupBy(node.alias("node")).agg(F.sum(peak).cast("double").alias("gflops"))
    return total.withColumn("published", F.floor(F.col("gflops") / 10).cast("double") * 10)


def scale_runtime(seconds: float, peak_old: float, peak_new: float) -> float:
    """What a runtime becomes on hardware of another peak, all else equal."""
    if peak_old <= 0 or peak_new <= 0:
        raise ValueError("peaks are positive")
    return seconds * peak_old / peak_new
