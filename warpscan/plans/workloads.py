"""The experiment workloads on the given tables: answers, runtimes and measures by method, series, length, option and profile.

A workload is a list of cells.  ``run`` times them and ``answers`` keeps what doesn't depend on the machine, so both show the
same searches.  Every workload but W10 and W11 runs under both profiles: the plain distance as defined, and the customary banded,
normalised one.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import portions, queue, search
from ..operators.cascade import Cascade
from ..sources import series as src
from . import carriers as c
from . import costmodel, metrics

SCHEMA = "workload string, series string, method string, n int, option string, profile string, seconds double, speedup double, efficiency double, windows long, unpruned_share double, queued long, flushes long, bytes long, gpu_seconds double, fpga_seconds double, start long, distance double"
ANSWER = "workload string, series string, method string, n int, option string, profile string, windows long, start long, distance double"
SERIES = {"WALK": c.walk, "EV": c.events, "SMOOTH": c.smooth, "REV": c.revenue}
#: Profiles: the plain distance as defined, and the customary banded, normalised one.
PROFILES = {"plain": {}, "banded": {"cost": "sq", "band": 0.05, "norm": "z"}}

METHODS: dict[str, Callable] = {
    "exhaustive": search.exhaustive,
    "serial": lambda b, q, **o: search.serial(b, q, chunk=256, **o),
    "portioned": lambda b, q, **o: search.portioned(b, q, **o),
    "portioned_private": lambda b, q, **o: search.portioned(b, q, bsf="private", **o),
    "portioned_seeded": lambda b, q, **o: search.portioned(b, q, bsf="seeded", **o),
    "portioned_waves": lambda b, q, **o: search.portioned(b, q, bsf="waves", **o),
    "split_50": lambda b, q, **o: search.split(b, q, 0.5, **o),
    "queued_fused": lambda b, q, **o: search.queued(b, q, queue_order="lb", **o),
    "queued_exchange": lambda b, q, **o: search.queued(b, q, refine="exchange", **o),
}
MAIN = ("serial", "portioned", "split_50", "queued_fused", "queued_exchange")
NAMES = tuple(f"W{i}" for i in range(1, 10))


@dataclass(frozen=True)
class Cell:
    series: str
    n: int
    method: str
    option: str
    run: Callable  # of blocks, queries and the profile's options


@dataclass(frozen=True)
class Grid:
    """Lengths and option values; the small one is for checks."""

    lengths: tuple[int, ...] = (16, 32, 64, 128, 256)
    n: int = 64
    per_thread: tuple[int, ...] = (1, 2, 5, 10, 20, 50)
    alphas: tuple[float, ...] = (0, 0.25, 0.5, 0.75, 1)
    pieces: tuple[int, ...] = (1000, 10_000, 100_000)
    cores: int = 8


FULL, SMALL = Grid(), Grid((8, 16), 16, (1, 10), (0, 0.5, 1), (300, 2400))


def _methods(series: str, n: int, names) -> list[Cell]:
    return [Cell(series, n, m, "", METHODS[m]) for m in names]


def cells(name: str, grid: Grid = FULL) -> list[Cell]:
    """W1 walk and W2 measured series by length; W3 queue size, after the parallel search that it is compared with; W4 all methods;
    W5 native form; W6 split share; W7 transfer size; W8 cascade ablation; W9 threshold sharing; W10 many series.

    The first cell of each series and length is the reference of speedups.
    """
    n = grid.n
    if name == "W1":
        return [x for m in grid.lengths for x in _methods("WALK", m, MAIN)]
    if name == "W2":
        return [x for s in ("EV", "SMOOTH", "REV") for m in grid.lengths for x in _methods(s, m, MAIN)]
    if name == "W3":
        sizes = [(w, queue.capacity(grid.cores, 4, w)) for w in grid.per_thread]
        return [
            x
            for s in ("WALK", "SMOOTH")
            for x in [
                *_methods(s, n, ("portioned",)),
                *(Cell(s, n, "queued_fused", f"W={w}", lambda b, q, z=z, **o: search.queued(b, q, capacity=z, **o)) for w, z in sizes),
                *(Cell(s, n, "queued_exchange", f"W={w}", lambda b, q, z=z, **o: search.queued(b, q, capacity=z, max_candidates=z, refine="exchange", **o)) for w, z in sizes),
            ]
        ]
    if name == "W4":
        return [x for s in SERIES for x in _methods(s, n, [m for m in METHODS if m != "exhaustive"])]
    if name == "W5":
        return [
            *_methods("WALK", n, ("portioned",)),
            Cell("WALK", n, "native", f"{4 * grid.cores} workers", lambda b, q, **o: search.native(b, q, workers=4 * grid.cores, **o)),
            Cell("WALK", n, "native", "1 worker", lambda b, q, **o: search.native(b, q, workers=1, **o)),
        ]
    if name == "W6":
        return [*_methods("WALK", n, ("portioned",)), *(Cell("WALK", n, "split", f"alpha={a}", lambda b, q, a=a, **o: search.split(b, q, a, **o)) for a in grid.alphas)]
    if name == "W7":
        return [*_methods("WALK", n, ("split_50",)), *(Cell("WALK", n, "split", f"points={k}", lambda b, q, k=k, **o: search.split(b, q, 0.5, transfer_points=k, **o)) for k in grid.pieces)]
    if name == "W8":
        stages = [(), ("endpoints",), ("envelope",), ("swapped",), ("endpoints", "envelope"), ("envelope", "swapped"), ("endpoints", "envelope", "swapped")]
        return [Cell("WALK", n, "portioned", "+".join(s) or "none", lambda b, q, s=s, **o: search.portioned(b, q, cascade=Cascade(s), bsf="shared", **o)) for s in stages]
    if name == "W9":
        return [Cell("WALK", n, "portioned", bsf, lambda b, q, bsf=bsf, **o: search.portioned(b, q, bsf=bsf, round_size=1024, **o)) for bsf in ("private", "shared", "seeded", "waves", "rounds")]
    raise ValueError(f"unknown workload {name}")


def synthetic(spark: SparkSession, points: int, n: int):
    """Blocks of a random walk of any length, kept in memory, and a piece of another walk as query."""
    size = max(10 * n, min(1 << 20, -(-points // (4 * spark.sparkContext.defaultParallelism))))
    blocks = portions.blocks(src.walk(spark, points), n, size).persist()
    blocks.count()
    return blocks, [("piece", c.piece(src.walk(spark, n, seed=7), 1, n))]


def task(spark: SparkSession, d: str, series: str, n: int):
    """Blocks of the target, kept in memory, and the tail as query: methods are timed without the cutting.

    The series is made once and cut whole; the tail and the target are read from its blocks.  Blocks lie in a few partitions of equally many,
    as every search passes over them several times, with a Python task for each partition.
    """
    size = max(0, c.SIZES[series](spark, d) - n)
    whole = portions.dealt(c.block_frame(SERIES[series](spark, d), n, size), -(-size // c.block_points(spark, n, size))).persist()
    total = whole.agg(F.coalesce(F.max(F.col("first_pos") + F.col("n_own") - 1), F.lit(0))).first()[0]
    q = c.last_points(whole, total, n)
    blocks = portions.ended(whole, total - n).persist()
    blocks.count()
    whole.unpersist()
    return blocks, [("tail", q)]


def measure(cell: Cell, blocks: DataFrame, q, profile: str) -> dict:
    """Runs a search once and reads answer and counts from its rows."""
    def go():
        result = cell.run(blocks, q, **PROFILES[profile])
        kept = result.raw.persist()
        return result, kept, search.closest(kept.where("start is not null and distance < double('Infinity')")).first()

    (result, kept, best), seconds = metrics.timed(go)
    s = {r.stage: r.w for r in kept.where("stage is not null").groupBy("stage").agg(F.sum("windows").alias("w")).collect()}
    kept.unpersist()
    result.release()
    windows, queued = sum(s.get(e, 0) for e in metrics.ENDS), s.get("queued", 0)
    return {
        "series": cell.series, "method": cell.method, "n": cell.n, "option": cell.option, "profile": profile, "seconds": seconds, "windows": windows,
        "unpruned_share": s.get("exact", 0) / windows if windows else None, "queued": queued, "flushes": s.get("flushes", 0), "bytes": queued * (16 + 16 * cell.n) + 8 * s.get("sent", 0),
        "start": best and best.start, "distance": best and float(best.distance),
    }


def _each(spark: SparkSession, d: str, name: str, grid: Grid) -> list[dict]:
    rows, todo = [], cells(name, grid)
    for series, n in dict.fromkeys((x.series, x.n) for x in todo):
        blocks, q = task(spark, d, series, n)
        for profile in PROFILES:
            rows += [measure(x, blocks, q, profile) | {"workload": name} for x in todo if (x.series, x.n) == (series, n)]
        blocks.unpersist()
    return rows


def answers(spark: SparkSession, d: str, name: str, grid: Grid = SMALL) -> DataFrame:
    """The answer and the number of windows of every cell."""
    names = [x.split()[0] for x in ANSWER.split(", ")]
    rows = [tuple(round(r[x], 6) if x == "distance" and r[x] is not None else r[x] for x in names) for r in _each(spark, d, name, grid)]
    return spark.createDataFrame(rows, ANSWER)


def many_series(spark: SparkSession, d: str, n: int = 32) -> list[dict]:
    """W10: one search over many series, by series."""
    rows = []
    for key in ("event_type", "user_id"):
        blocks, q = c.block_frame(c.events(spark, d, key), n), [("head", c.piece(c.events(spark, d), 1, n))]
        cell = Cell(key, n, "portioned", "by series", lambda b, q, **o: search.portioned(b, q, scope="series", **o))
        rows += [measure(cell, blocks, q, p) | {"workload": "W10"} for p in PROFILES]
    return rows


def local_matches(spark: SparkSession, d: str, n: int = 32) -> DataFrame:
    """W11: matches within 1.2 times the least distance that are best among their neighbours."""
    blocks, q = task(spark, d, "REV", n)
    least = search.portioned(blocks, q).matches.first().distance
    return search.local_best(blocks, q, 1.2 * least)


def run(spark: SparkSession, d: str, name: str, grid: Grid | None = None) -> DataFrame:
    """Seconds and measures of every cell; speedup and efficiency against the first of its series, length and profile.

    In W4, seconds are also scaled by peaks from the host to the newer graphics and gate-array parts.
    """
    cores = spark.sparkContext.defaultParallelism
    grid = grid or Grid(cores=cores)
    if name == "W11":
        found, seconds = metrics.timed(lambda: local_matches(spark, d).count())
        rows = [{"workload": name, "series": "REV", "method": "local_best", "n": 32, "option": f"found={found}", "profile": "plain", "seconds": seconds}]
    else:
        rows = many_series(spark, d) if name == "W10" else _each(spark, d, name, grid)
    first: dict = {}
    for r in rows:
        r["speedup"] = metrics.speedup(first.setdefault((r["series"], r["n"], r["profile"]), r["seconds"]), r["seconds"])
        r["efficiency"] = metrics.efficiency(r["speedup"], 1.0, cores)
        if name == "W4":
            for part in ("gpu", "fpga"):
                r[f"{part}_seconds"] = costmodel.scale_runtime(r["seconds"], costmodel.PEAKS["host"], costmodel.PEAKS[f"{part}_newer"])
    names = [x.split()[0] for x in SCHEMA.split(", ")]
    return spark.createDataFrame([tuple(r.get(x) for x in names) for r in rows], SCHEMA)
