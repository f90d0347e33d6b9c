"""Times the headline searches at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one line of JSON.

``python bench.py W3 W9`` runs whole workloads instead and prints their rows.
"""

from __future__ import annotations

import json
import os
import sys
import time


def main() -> None:
    here = os.path.dirname(os.path.abspath(__file__))
    os.environ["PYTHONPATH"] = os.pathsep.join([here, os.environ.get("PYTHONPATH", "")])
    sys.path.insert(0, here)
    from pyspark.sql import SparkSession

    from warpscan import registry
    from warpscan.plans import workloads

    d, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.driver.memory", "8g")
        .config("spark.sql.shuffle.partitions", cpus)
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    if sys.argv[1:]:
        for name in sys.argv[1:]:
            for r in workloads.run(spark, d, name).collect():
                print(json.dumps({k: round(v, 4) if isinstance(v, float) else v for k, v in r.asDict().items() if v is not None}))
        return
    seconds: dict[str, float] = {}
    registry.flagship(spark, d).collect()  # warms up

    def timed(series, blocks, q, n, methods, profile="banded"):
        for method in methods:
            cell = workloads.Cell(series, n, method, "", workloads.METHODS[method])
            tag = "" if profile == "banded" else f"_{profile}"
            seconds[f"{method}_{series}_{n}{tag}"] = round(workloads.measure(cell, blocks, q, profile)["seconds"], 3)

    # a walk long enough that the search and not the start of jobs is timed
    points = int(os.environ.get("BENCH_POINTS", "10000000"))
    blocks, q = workloads.synthetic(spark, points, 128)
    timed(f"SYN{points}", blocks, q, 128, workloads.MAIN)
    timed(f"SYN{points}", blocks, q, 128, ("portioned", "queued_fused"), "plain")
    blocks.unpersist()
    for series, n in (("WALK", 64), ("WALK", 256), ("EV", 64), ("SMOOTH", 64), ("REV", 64)):
        blocks, q = workloads.task(spark, d, series, n)
        timed(series, blocks, q, n, workloads.MAIN)
        if n == 64:
            timed(series, blocks, q, n, workloads.MAIN[1:], "plain")
        blocks.unpersist()
    for name in ("series_walk", "series_daily_revenue", "window_stats", "best_per_user", "best_queued_fused", "events_sessions"):
        t = time.perf_counter()
        registry.QUERIES[name](spark, d).write.format("noop").mode("overwrite").save()
        seconds[name] = round(time.perf_counter() - t, 3)
    print(json.dumps({"metric": "total of headline searches", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": os.path.basename(d).removeprefix("sf")}))
    spark.stop()


if __name__ == "__main__":
    main()
