"""Best-match search: exhaustive, serial, by portions, split in two, and pruned, queued and refined.

Every method scans blocks (or portions) with an Arrow kernel, and reduces a few rows for each
query.  Thresholds only ever are exact distances of real windows, so a stale one costs time and never
the answer.  All methods return matches in the total order (distance, series, start) and counts of windows by stage.

Searches by query exchange thresholds through the driver, which gets a row for each query (their number is
checked).  Searches by series exchange none: each task finds the first threshold of a series in its own blocks.
"""

from __future__ import annotations

from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass, field, replace

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark import StorageLevel
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import kernels as k
from ..schemas import RAW
from . import portions
from .cascade import STAGES, Cascade, exact
from .queue import LocalQueue

_RAW_NAMES = [c.split()[0] for c in RAW.split(", ")]
_RAW_TYPES = [pa.string(), pa.string(), pa.int64(), pa.int64(), pa.float64(), pa.string(), pa.int64()]
#: Queries that one search may broadcast, and series whose sizes it may.
MOST_QUERIES, MOST_SIZES = 10_000, 100_000


@dataclass
class SearchResult:
    raw: DataFrame
    method: str
    length: dict
    scope: str = "query"
    held: list = field(default_factory=list)

    @property
    def matches(self) -> DataFrame:
        """The closest window of each query (and series, if searched by series)."""
        best = closest(self.raw.where("start is not null and distance < double('Infinity')"), self.scope)
        n = F.create_map(*[F.lit(x) for kv in self.length.items() for x in kv]) if self.length else F.lit(None).cast("map<string,int>")
        return best.select("query_id", "series_id", "start", F.element_at(n, F.col("query_id")).alias("length"), "distance", F.lit(1).alias("rank"))

    @property
    def stats(self) -> DataFrame:
        rows = self.raw.where("stage is not null").groupBy("query_id", "series_id", "portion", "stage").agg(F.sum("windows").alias("windows"))
        return rows.select(F.lit(self.method).alias("method"), "query_id", "series_id", "portion", "stage", "windows")

    def release(self) -> None:
        """Lets go of what the search keeps in memory between its jobs."""
        for frame in self.held:
            frame.unpersist()


def closest(rows: DataFrame, scope: str = "query", *others: DataFrame) -> DataFrame:
    """The first of all rows in the order (distance, series_id, start), for each query or each query and series."""
    for other in others:
        rows = rows.unionByName(other)
    keys = ["query_id", "series_id"] if scope == "series" else ["query_id"]
    best = rows.groupBy(*keys).agg(F.min(F.struct("distance", "series_id", "start")).alias("m"))
    return best.select("query_id", "m.series_id", "m.start", "m.distance")


def plans_of(queries, cost: str = "abs", band=None, norm: str = "none", program: str = "rows") -> list[k.Plan]:
    """Queries from a list of (id, values) or a frame (query_id, q) of checked size."""
    if isinstance(queries, DataFrame):
        queries = [(r.query_id, r.q) for r in queries.select("query_id", "q").orderBy("query_id").limit(MOST_QUERIES + 1).collect()]
    if len(queries) > MOST_QUERIES:
        raise ValueError(f"more than {MOST_QUERIES} queries: search them in groups")
    return [k.prepare(i, q, cost, band, norm, program) for i, q in queries]


@dataclass(frozen=True)
class Scan:
    """What a kernel needs besides its blocks."""

    plans: list
    cascade: Cascade = Cascade()
    chunk: int = 2400
    limits: dict = field(default_factory=dict)  # key -> threshold to start from
    scope: str = "query"
    share: bool = True  # whether blocks of one task share their threshold
    everything: dict | None = None  # key -> emit every window up to this distance, and keep the threshold there
    side: tuple | None = None  # (alpha, 0 or 1): the first alpha of a series' windows, or the others
    drop_last: bool = False  # whether a series' last window stays out
    banned: tuple = ()  # (query, series, first start, last start) that must not match
    resume: dict = field(default_factory=dict)  # (query, series, block) -> start from which to go on
    capacity: int = 0  # of the queue; 0: no queue
    reorder: bool = False  # refine lowest bounds first
    seeds: int = 0  # exact distances for a first threshold
    stride: int = 64  # windows from one to the next whose bound seeding looks at
    prefetch: bool = False
    rounds: tuple = (0, 0)  # the first, and the one after the last
    round_size: int = 4096
    falls: dict = field(default_factory=dict)  # query -> (round, distance) in order: what all blocks together reach in a round

    def key(self, query: str, series: str):
        return (query, series) if self.scope == "series" else query


class _Best:
    """Closest window so far by key; thresholds come from outside or from matches."""

    def __init__(self, scan: Scan):
        self.scan, self.found, self.limit = scan, {}, dict(scan.limits)

    def threshold(self, key) -> float:
        return self.scan.everything.get(key, -np.inf) if self.scan.everything is not None else self.limit.get(key, np.inf)

    def offer(self, key, series: str, start: np.ndarray, distance: np.ndarray) -> None:
        if not len(distance) or not np.isfinite(low := distance.min()):
            return
        first = (float(low), series, int(start[distance == low].min()))
        if key not in self.found or first < self.found[key]:
            self.found[key] = first
            self.limit[key] = min(first[0], self.limit.get(key, np.inf))


def _batch(rows: list[tuple]) -> pa.RecordBatch:
    """A few rows: counts, and closest windows."""
    cols = list(zip(*rows, strict=True)) if rows else [()] * len(_RAW_NAMES)
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, _RAW_TYPES, strict=True)], names=_RAW_NAMES)


def _many(query: str, series: str, block: int, start: np.ndarray, distance: np.ndarray) -> pa.RecordBatch:
    """Many windows of one query and block, from arrays."""
    n = len(start)
    cols = [pa.repeat(pa.scalar(query, pa.string()), n), pa.repeat(pa.scalar(series, pa.string()), n), pa.repeat(pa.scalar(block, pa.int64()), n), pa.array(start, pa.int64()), pa.array(distance, pa.float64()), pa.nulls(n, pa.string()), pa.nulls(n, pa.int64())]
    return pa.RecordBatch.from_arrays(cols, names=_RAW_NAMES)


@dataclass
class _Block:
    series: str
    block: int
    first: int
    own: int
    vals: np.ndarray
    lo: int | None
    hi: int | None
    points: int | None


_BLOCK_COLUMNS = ("series_id", "block_id", "first_pos", "n_own", "vals", "lo_start", "hi_start", "points")


def _columns(blocks: DataFrame) -> DataFrame:
    return blocks.select(*[c for c in _BLOCK_COLUMNS if c in blocks.columns])


def _ahead(batches):
    """The same batches, the next one being read while one is worked off."""
    with ThreadPoolExecutor(1) as reader:
        source = iter(batches)
        coming = reader.submit(next, source, None)
        while (now := coming.result()) is not None:
            coming = reader.submit(next, source, None)
            yield now


def _blocks_of(batches, scan: Scan):
    for b in _ahead(batches) if scan.prefetch else batches:
        cols = {c: b.column(c) for c in b.schema.names}
        for i in range(b.num_rows):
            more = [cols[c][i].as_py() if c in cols else None for c in ("lo_start", "hi_start", "points")]
            yield _Block(cols["series_id"][i].as_py(), cols["block_id"][i].as_py(), cols["first_pos"][i].as_py(), cols["n_own"][i].as_py(), cols["vals"][i].values.to_numpy(zero_copy_only=False), *more)


def _spans(scan: Scan, plan: k.Plan, windows: k.Windows, b: _Block):
    """Ranges of windows (from 0) of a block that take part."""
    lo, hi = 0, windows.count
    lo = max(lo, (b.lo - b.first) if b.lo is not None else 0)
    hi = min(hi, (b.hi - b.first + 1) if b.hi is not None else hi)
    if scan.drop_last:
        hi = min(hi, b.points - plan.n - b.first + 1)
    if scan.side:
        cut = int(np.floor(scan.side[0] * max(0, b.points - plan.n + 1)))  # the last start of the first side
        lo, hi = (lo, min(hi, cut - b.first + 1)) if scan.side[1] == 0 else (max(lo, cut + 1 - b.first), hi)
    lo = max(lo, scan.resume.get((plan.query_id, b.series, b.block), b.first) - b.first)
    spans = [(lo, hi)] if lo < hi else []
    for query, of, x, y in scan.banned:
        if query == plan.query_id and of == b.series:
            x, y = x - b.first, y - b.first
            spans = [s for u, v in spans for s in ((u, min(v, x)), (max(u, y + 1), v)) if s[0] < s[1]]
    return spans


def _seeded(scan: Scan, plan: k.Plan, windows: k.Windows, spans) -> tuple[np.ndarray, np.ndarray]:
    """Among every stride-th window, those with the lowest bounds, and their exact distances."""
    at = np.concatenate([np.arange(a, b, scan.stride) for a, b in spans] or [np.zeros(0, np.int64)])
    low, place = np.zeros(0), np.zeros(0, np.int64)
    for c in range(0, len(at), scan.chunk):
        got, lb, *_ = scan.cascade.run(windows, plan, 0, 0, np.inf, at[c : c + scan.chunk])
        low, place = np.concatenate([low, lb]), np.concatenate([place, got])
        keep = np.argsort(low, kind="stable")[: scan.seeds]
        low, place = low[keep], place[keep]
    return place, exact(windows, plan, place, None)


#: Windows that are looked at together where the threshold falls after each: so many after a fall, and at most.
_FEW, _MOST = 64, 4096


def _distances(scan: Scan, plan: k.Plan, windows: k.Windows, best: _Best, key, a: int, b: int, counts: dict):
    """(threshold, places, distances) of those of windows a to b - 1 that reach the exact distance, chunk by chunk.  The threshold may fall
    between chunks; chunks of one window are looked at many at once, with the outcome that they have one by one."""
    if scan.cascade.skips(windows, plan, best.threshold(key)):
        counts["block"] = counts.get("block", 0) + b - a
        return
    one_by_one = scan.chunk == 1 and scan.everything is None
    step = _FEW if one_by_one else scan.chunk
    while a < b:
        end, limit = min(b, a + step), best.threshold(key)
        if one_by_one:
            at, d, stopped = scan.cascade.in_order(windows, plan, a, end, limit)
        else:
            at, _, parts, by_query, stopped = scan.cascade.run(windows, plan, a, end, limit)
            d = exact(windows, plan, at, limit, parts, by_query) if scan.cascade.stages else exact(windows, plan, at, limit)
        for stage, n in stopped.items():
            counts[stage] += n
        counts["exact"] += len(at)
        yield limit, at, d
        if one_by_one:
            step = _FEW if best.threshold(key) < limit else min(2 * step, _MOST)
        a = end


def _scan(batches, scan: Scan):
    """Cascade, then exact distances, chunk by chunk; the threshold falls after each chunk."""
    best = _Best(scan)
    for block in _blocks_of(batches, scan):
        out = []
        for plan in scan.plans:
            key = scan.key(plan.query_id, block.series)
            if not scan.share:
                best = _Best(scan)
            windows = k.Windows.of(block.vals, plan.n, block.own, plan.norm)
            counts = dict.fromkeys([*scan.cascade.stages, "exact"], 0)
            spans = _spans(scan, plan, windows, block)
            if scan.seeds and spans and not np.isfinite(best.threshold(key)):
                at, d = _seeded(scan, plan, windows, spans)
                best.offer(key, block.series, block.first + at, d)
            for a, b in spans:
                for limit, at, d in _distances(scan, plan, windows, best, key, a, b, counts):
                    if scan.everything is None:
                        best.offer(key, block.series, block.first + at, d)
                    elif (near := d <= limit).any():
                        yield _many(plan.query_id, block.series, block.block, block.first + at[near], d[near])
            out += [(plan.query_id, block.series, block.block, None, None, stage, n) for stage, n in counts.items()]
            if key in best.found:
                d, s, at = best.found[key]
                out.append((plan.query_id, s, block.block, at, d, None, None))
        yield _batch(out)


def _scan_rounds(batches, scan: Scan):
    """Rounds of windows of each block, each under the least of the block's own distances before it and of what other blocks found in earlier
    rounds, as far as ``falls`` tells.  Without it, rows without a start bring the rounds in which a block gets under its threshold, and it."""
    for block in _blocks_of(batches, scan):
        rows = []
        for plan in scan.plans:
            key, best = scan.key(plan.query_id, block.series), _Best(scan)
            windows = k.Windows.of(block.vals, plan.n, block.own, plan.norm)
            spans, counts = _spans(scan, plan, windows, block), dict.fromkeys([*scan.cascade.stages, "exact"], 0)
            falls = scan.falls.get(plan.query_id, ())
            known = 0
            for r in range(scan.rounds[0], min(scan.rounds[1], -(-windows.count // scan.round_size))):
                while known < len(falls) and falls[known][0] < r:
                    best.limit[key] = min(best.threshold(key), falls[known][1])
                    known += 1
                before = best.threshold(key)
                for a, b in spans:
                    a, b = max(a, r * scan.round_size), min(b, (r + 1) * scan.round_size)
                    for _, at, d in _distances(scan, plan, windows, best, key, a, b, counts) if a < b else ():
                        best.offer(key, block.series, block.first + at, d)
                if scan.scope == "query" and not falls and best.threshold(key) < before:
                    rows.append((plan.query_id, block.series, block.block, None, best.threshold(key), None, r))
            rows += [(plan.query_id, block.series, block.block, None, None, stage, n) for stage, n in counts.items()]
            if key in best.found:
                d, s, at = best.found[key]
                rows.append((plan.query_id, s, block.block, at, d, None, None))
        yield _batch(rows)


def _queued(batches, scan: Scan):
    """Cascade into a bounded queue; a full queue is refined as one batch, the rest at the end of the data."""
    best, queues, tally = _Best(scan), {}, {}

    def refine(key) -> None:
        items = queues[key].drain()
        count = tally.setdefault((items[0][0].query_id, items[0][1].series, items[0][1].block), {})
        count["flushes"] = count.get("flushes", 0) + 1
        if scan.reorder:
            items.sort(key=lambda x: float(x[3].min()))
        for plan, block, windows, lb, at, parts, by_query in items:
            own = tally.setdefault((plan.query_id, block.series, block.block), {})
            limit = best.threshold(key)
            order = np.argsort(lb, kind="stable") if scan.reorder else np.arange(len(at))
            keep = order[lb[order] <= k.slack(limit)]  # the threshold may have fallen since they were queued
            own["requeue_pruned"] = own.get("requeue_pruned", 0) + len(at) - len(keep)
            own["exact"] = own.get("exact", 0) + len(keep)
            best.offer(key, block.series, block.first + at[keep], exact(windows, plan, at[keep], limit, parts[keep], by_query[keep]))

    for block in _blocks_of(batches, scan):
        for plan in scan.plans:
            key = scan.key(plan.query_id, block.series)
            queue = queues.setdefault(key, LocalQueue(scan.capacity))
            windows = k.Windows.of(block.vals, plan.n, block.own, plan.norm)
            count = tally.setdefault((plan.query_id, block.series, block.block), dict.fromkeys([*scan.cascade.stages, "queued", "exact"], 0))
            for a, b in _spans(scan, plan, windows, block):
                for c in range(a, b, scan.chunk):
                    at, lb, parts, by_query, stopped = scan.cascade.run(windows, plan, c, min(b, c + scan.chunk), best.threshold(key))
                    for stage, n in stopped.items():
                        count[stage] += n
                    count["queued"] += len(at)
                    while len(at):
                        n = queue.room()
                        if queue.push((plan, block, windows, lb[:n], at[:n], parts[:n], by_query[:n]), min(n, len(at))):
                            refine(key)
                        at, lb, parts, by_query = at[n:], lb[n:], parts[n:], by_query[n:]
    for key, queue in queues.items():
        if queue.items:
            refine(key)
    rows = [(q, s, b, None, None, stage, n) for (q, s, b), c in tally.items() for stage, n in c.items()]
    for key, (d, series, at) in best.found.items():
        rows.append((key[0] if scan.scope == "series" else key, series, -1, at, d, None, None))
    yield _batch(rows)


def _run(blocks: DataFrame, scan: Scan, kernel=_scan, profile=None) -> DataFrame:
    shared = blocks.sparkSession.sparkContext.broadcast(scan)
    return _columns(blocks).mapInArrow(lambda it: kernel(it, shared.value), RAW, profile=profile)


def _result(raw: DataFrame, method: str, scan: Scan, held=()) -> SearchResult:
    return SearchResult(raw, method, {p.query_id: p.n for p in scan.plans}, scan.scope, list(held))


def _limits(raw: DataFrame, scan: Scan) -> dict:
    """Best distances so far: a row for each query comes to the driver.  Series exchange none."""
    if scan.scope == "series":
        return {}
    rows = closest(raw.where("start is not null and distance < double('Infinity')")).collect()
    return {r.query_id: r.distance for r in rows}


def _lower(known: dict, more: dict) -> dict:
    return {key: min(known.get(key, np.inf), more.get(key, np.inf)) for key in {*known, *more}}


def sized(blocks: DataFrame) -> DataFrame:
    """Adds the number of points of each block's series; the sizes are broadcast if they are few enough."""
    sizes = blocks.groupBy("series_id").agg(F.max(F.col("first_pos") + F.col("n_own") - 1).alias("points"))
    few = sizes.limit(MOST_SIZES + 1).count() <= MOST_SIZES
    return blocks.join(F.broadcast(sizes) if few else sizes, "series_id")


def limited(blocks: DataFrame, lo=None, hi=None) -> DataFrame:
    """Restricts the starts of windows by expressions, which may use the series' number of points, ``points``."""
    out = sized(blocks)
    if lo is not None:
        out = out.withColumn("lo_start", lo.cast("long"))
    if hi is not None:
        out = out.withColumn("hi_start", hi.cast("long"))
    return out


def exhaustive(blocks: DataFrame, queries, *, scope="query", last_window="keep", chunk=2400, **profile) -> SearchResult:
    """The exact distance of every window; last_window='drop' leaves out each query's last one."""
    scan = Scan(plans_of(queries, **profile), Cascade(()), chunk, scope=scope, drop_last=last_window == "drop")
    return _result(_run(sized(blocks) if scan.drop_last else blocks, scan), "exhaustive", scan)


def serial(blocks: DataFrame, queries, *, cascade=Cascade(), chunk=1, scope="query", **profile) -> SearchResult:
    """One ordered pass over each series with one threshold: the baseline, in one task for each series."""
    scan = Scan(plans_of(queries, **profile), cascade, chunk, scope=scope)
    shared = blocks.sparkSession.sparkContext.broadcast(scan)

    def run(table):
        ordered = table.sort_by("block_id").combine_chunks()
        return pa.Table.from_batches(list(_scan(ordered.to_batches(), shared.value)))

    return _result(_columns(blocks).groupBy("series_id").applyInArrow(run, RAW), "serial", scan)


def _by_planner(blocks: DataFrame, plans: list):
    """The planner's choice from the number of points and blocks, which a scan of two columns gives."""
    from ..plans import planner

    points, count = blocks.agg(F.coalesce(F.sum("n_own"), F.lit(0)), F.count("*")).first()
    cores = blocks.sparkSession.sparkContext.defaultParallelism
    return planner.choose(points, max((p.n for p in plans), default=1), len(plans), cores, 1 << 30, 0.0, blocks=count)


def portioned(blocks: DataFrame, queries, *, bsf=None, seeds=4, round_size=4096, wave_blocks=None, cascade=Cascade(), chunk=2400, scope="query", limits=None, prefetch=False, resources=None, **profile) -> SearchResult:
    """All blocks in parallel.  ``bsf`` says who shares thresholds: private (nobody), shared (blocks of a task), seeded (a
    broadcast of the best of a sample first), waves (a broadcast after each ``wave_blocks`` blocks of a series; each block is read
    once), or rounds (a broadcast after each round_size windows of all blocks); the planner chooses if it
    is None.

    Rounds are worked off in spans that grow: a first pass tells in which rounds thresholds fall, and a second one, if any did, gives each
    round the threshold that all rounds before it leave.  So blocks are read about a dozen times, whatever the number of rounds:
    persist or store them.

    ``prefetch`` reads the next blocks while some are worked off; ``resources`` is a profile of executors to run on.
    """
    scan = Scan(plans_of(queries, **profile), cascade, chunk, dict(limits or {}), scope, share=bsf not in ("private", "rounds"), prefetch=prefetch)
    if bsf is None:
        bsf = _by_planner(blocks, scan.plans).bsf
    if bsf == "seeded":
        # by series, each task makes its own first threshold
        now = replace(scan, seeds=seeds) if scope == "series" else replace(scan, limits=_lower(scan.limits, _seed(blocks, scan, seeds)))
        return _result(_run(blocks, now, profile=resources), "portioned_seeded", scan)
    if bsf not in ("rounds", "waves"):
        return _result(_run(blocks, scan, profile=resources), f"portioned_{bsf}", scan)
    if bsf == "rounds":
        held, parts = _in_rounds(blocks, scan, round_size, resources)
    else:
        held, known = [], dict(scan.limits)
        for frame in _waves(blocks, wave_blocks):
            held.append(_run(frame, replace(scan, limits=known)).persist(StorageLevel.MEMORY_AND_DISK))
            known = _lower(known, _limits(held[-1], scan))
        parts = held
    raw = parts[0] if parts else _run(blocks, scan)
    for more in parts[1:]:
        raw = raw.unionByName(more)
    return _result(raw, f"portioned_{bsf}", scan, held)


def _in_rounds(blocks: DataFrame, scan: Scan, size: int, resources=None, most: int = 1 << 20) -> tuple[list, list]:
    """What is held in memory, and the rows of all rounds, each under the threshold that all rounds before it leave.

    A block's own minima don't depend on the others' thresholds, so one pass over a span of rounds finds where each query's threshold falls: at most
    ``most`` rounds of queries, which come to the driver.  Where none does, the pass stands; else a second one knows them.
    """
    total = -(-(blocks.agg(F.max("n_own")).first()[0] or 0) // size)
    at, known, held, span = 0, dict(scan.limits), [], 1
    while at < total and scan.plans:
        # series exchange nothing, so all their rounds go together
        end = total if scan.scope == "series" else min(total, at + max(1, min(span, most // len(scan.plans))))
        now = replace(scan, limits=known, rounds=(at, end), round_size=size)
        rows = _run(blocks, now, _scan_rounds, resources).persist(StorageLevel.MEMORY_AND_DISK)
        falls: dict = {}
        for r in rows.where("start is null and stage is null").groupBy("query_id", "windows").agg(F.min("distance").alias("d")).orderBy("query_id", "windows").collect():
            own = falls.setdefault(r.query_id, [])
            if not own or r.d < own[-1][1]:
                own.append((r.windows, r.d))
        if any(own[0][0] < end - 1 for own in falls.values()):
            rows.unpersist()
            rows = _run(blocks, replace(now, falls=falls), _scan_rounds, resources).persist(StorageLevel.MEMORY_AND_DISK)
        held.append(rows)
        known = _lower(known, {q: own[-1][1] for q, own in falls.items()})
        at, span = end, 4 * span
    return held, [rows.where("start is not null or stage is not null") for rows in held]


def _waves(blocks: DataFrame, wave_blocks: int | None) -> list[DataFrame]:
    """Blocks in ranges of block ids, by default a quarter of all, but one to four for each core.  Stored blocks are sorted by id, so
    each is read once."""
    last = blocks.agg(F.max("block_id")).first()[0]
    if last is None:
        return []
    cores = blocks.sparkSession.sparkContext.defaultParallelism
    size = wave_blocks or min(4 * cores, max(cores, -(-(last + 1) // 4)))
    return [blocks.where(F.col("block_id").between(a, a + size - 1)) for a in range(0, last + 1, size)]


def native(blocks: DataFrame, queries, *, workers: int, lanes: int = 240, resources=None, **options) -> SearchResult:
    """The portioned search as it runs on the other processor alone: its number of workers, each with ``lanes`` windows at a time.

    ``resources`` is the profile of that processor's executors where the cluster manager has one.
    """
    got = portioned(blocks.repartition(workers, "series_id", "block_id"), queries, chunk=lanes, resources=resources, **options)
    return replace(got, method="native")


def _seed_kernel(batches, scan: Scan):
    for block in _blocks_of(batches, scan):
        out = []
        for plan in scan.plans:
            windows = k.Windows.of(block.vals, plan.n, block.own, plan.norm)
            if spans := _spans(scan, plan, windows, block):
                place, d = _seeded(scan, plan, windows, spans)
                i = int(np.lexsort((place, d))[0])
                out.append((plan.query_id, block.series, block.block, block.first + int(place[i]), float(d[i]), None, None))
        yield _batch(out)


def _seed(blocks: DataFrame, scan: Scan, seeds: int) -> dict:
    """Thresholds from the exact distances of a few windows of each block: the lowest bounds of every stride-th."""
    return _limits(_run(blocks, replace(scan, seeds=seeds), _seed_kernel), scan)


def split(blocks: DataFrame, queries, alpha: float, *, cascade=Cascade(), chunk=2400, bsf="private", scope="query", transfer_points: int | None = None, **profile) -> SearchResult:
    """The first alpha of each series' windows on one side and the rest on the other; thresholds meet at the ends only.

    With ``transfer_points``, the first side's blocks are cut to pieces of so many points, which move to that side's
    tasks one by one; ``stats`` then counts the points that were sent, overlaps included.
    """
    scan = Scan(plans_of(queries, **profile), cascade, chunk, scope=scope, share=bsf != "private")
    longest = max((p.n for p in scan.plans), default=1)
    every, sides = sized(blocks), []
    if alpha > 0:
        own = every.where(F.col("first_pos") <= alpha * F.col("points"))
        if transfer_points:
            own = portions.recut(own, transfer_points, longest - 1).repartition("series_id", "block_id")
            sent = own.select(F.lit("").alias("query_id"), "series_id", F.col("block_id").alias("portion"), F.lit(None).cast("long").alias("start"), F.lit(None).cast("double").alias("distance"), F.lit("sent").alias("stage"), F.size("vals").cast("long").alias("windows"))
            sides.append(sent)
        sides.append(_run(own, replace(scan, side=(alpha, 0))))
    if alpha < 1:
        own = every.where(F.col("first_pos") + F.col("n_own") > alpha * (F.col("points") - longest + 1))
        sides.append(_run(own, replace(scan, side=(alpha, 1))))
    raw = sides[0]
    for more in sides[1:]:
        raw = raw.unionByName(more)
    return _result(raw, "split", scan)


# ---- prune, queue, refine ----------------------------------------------------------------------

_PRUNED = RAW + ", first_pos bigint, lb double, contrib array<double>, by_query boolean, points array<double>"
_PRUNED_TYPES = [*_RAW_TYPES, pa.int64(), pa.float64(), pa.list_(pa.float64()), pa.bool_(), pa.list_(pa.float64())]
_PRUNED_NAMES = [c.split()[0] for c in _PRUNED.split(", ")]


def _lists(rows: np.ndarray | None, n: int) -> pa.Array:
    """Rows of a matrix as lists, without a Python object for each."""
    if rows is None:
        return pa.nulls(n, pa.list_(pa.float64()))
    return pa.ListArray.from_arrays(pa.array(np.arange(n + 1) * rows.shape[1], pa.int32()), pa.array(np.ascontiguousarray(rows).ravel(), pa.float64()))


def _candidates(plan: k.Plan, block: _Block, windows: k.Windows, at: np.ndarray, lb: np.ndarray, parts: np.ndarray, by_query: np.ndarray, payload: str) -> pa.RecordBatch:
    n = len(at)
    plain = _many(plan.query_id, block.series, block.block, block.first + at, np.zeros(n)).columns
    plain[4] = pa.nulls(n, pa.float64())
    points = windows.raw(at) if payload == "points" else None
    more = [pa.repeat(pa.scalar(block.first, pa.int64()), n), pa.array(lb), _lists(None if payload == "ref" else parts, n), pa.array(by_query), _lists(points, n)]
    return pa.RecordBatch.from_arrays([*plain, *more], names=_PRUNED_NAMES)


def _pruned_rows(rows: pa.RecordBatch) -> pa.RecordBatch:
    """Counts and closest windows in the columns of candidates."""
    return pa.RecordBatch.from_arrays([*rows.columns, *(pa.nulls(rows.num_rows, t) for t in _PRUNED_TYPES[len(_RAW_TYPES) :])], names=_PRUNED_NAMES)


def _prune(batches, scan: Scan, payload: str, most: int, on_full: str):
    """Candidates of a task.  Once ``most`` are queued, the pruner refines the others itself (inline) or queues on (spill)."""
    best, queue = _Best(scan), LocalQueue(most)
    for block in _blocks_of(batches, scan):
        rows = []
        for plan in scan.plans:
            key = scan.key(plan.query_id, block.series)
            windows = k.Windows.of(block.vals, plan.n, block.own, plan.norm)
            counts = dict.fromkeys([*scan.cascade.stages, "queued", "exact"], 0)
            for a, b in _spans(scan, plan, windows, block):
                for c in range(a, b, scan.chunk):
                    limit = best.threshold(key)
                    at, lb, parts, by_query, stopped = scan.cascade.run(windows, plan, c, min(b, c + scan.chunk), limit)
                    for stage, n in stopped.items():
                        counts[stage] += n
                    n = min(len(at), queue.room()) if on_full == "inline" else len(at)
                    queue.push(None, n)
                    counts["queued"] += n
                    if n:
                        yield _candidates(plan, block, windows, at[:n], lb[:n], parts[:n], by_query[:n], payload)
                    if n < len(at):
                        counts["inline"] = counts.get("inline", 0) + len(at) - n
                        counts["exact"] += len(at) - n
                        best.offer(key, block.series, block.first + at[n:], exact(windows, plan, at[n:], limit, parts[n:], by_query[n:]))
            rows += [(plan.query_id, block.series, block.block, None, None, stage, n) for stage, n in counts.items()]
            if key in best.found:
                d, s, at = best.found[key]
                rows.append((plan.query_id, s, block.block, at, d, None, None))
        yield _pruned_rows(_batch(rows))


def _prune_waiting(batches, scan: Scan, payload: str, most: int, handed: int):
    """Candidates of a task whose pruner stops once ``most`` are queued.

    So many full queues as ``handed`` says go to a refining side of the task's own, which works one off while the pruner fills the next; the
    pruner goes on when that side is free, under what it had found by then.  At the next full queue the pruner stops for good and says where
    to go on.  What the task puts out depends on its blocks alone and not on which side was faster, as it may have to be made again.
    """
    known, queue, side, running = dict(scan.limits), LocalQueue(most), _Refiner(scan), None
    events: dict = {}
    with ThreadPoolExecutor(1) as other_side:
        for block in _blocks_of(batches, scan):
            rows = []
            for plan in scan.plans:
                key = scan.key(plan.query_id, block.series)
                windows = k.Windows.of(block.vals, plan.n, block.own, plan.norm)
                counts = dict.fromkeys([*scan.cascade.stages, "queued", "exact"], 0)
                for c, end in ((c, min(b, c + scan.chunk)) for a, b in _spans(scan, plan, windows, block) for c in range(a, b, scan.chunk)):
                    if not queue.room():
                        if not handed:
                            rows.append((plan.query_id, block.series, block.block, block.first + c, None, "resume", 0))
                            break
                        if running is not None:
                            if not running.done():
                                events["waits"] = events.get("waits", 0) + 1
                            known.update(running.result())
                        running = other_side.submit(side.take, pa.concat_batches(queue.drain()))
                        events["flushes"] = events.get("flushes", 0) + 1
                        handed -= 1
                    at, lb, parts, by_query, stopped = scan.cascade.run(windows, plan, c, end, known.get(key, np.inf))
                    for stage, n in stopped.items():
                        counts[stage] += n
                    counts["queued"] += len(at)
                    if len(at) and handed:
                        # with their points, so that the queue keeps no block
                        queue.push(_candidates(plan, block, windows, at, lb, parts, by_query, "points"), len(at))
                    elif len(at):
                        queue.push(None, len(at))
                        yield _candidates(plan, block, windows, at, lb, parts, by_query, payload)
                rows += [(plan.query_id, block.series, block.block, None, None, stage, n) for stage, n in counts.items()]
            yield _pruned_rows(_batch(rows))
        if running is not None:
            running.result()
    yield _pruned_rows(_batch([(p.query_id, None, None, None, None, stage, n) for p in scan.plans for stage, n in events.items()]))
    yield _pruned_rows(side.rows())
    unsent = {"points": (), "contrib": ("points",), "ref": ("points", "contrib")}[payload]
    for batch in filter(None, queue.drain()):
        yield pa.RecordBatch.from_arrays([pa.nulls(batch.num_rows, c.type) if name in unsent else c for name, c in zip(_PRUNED_NAMES, batch.columns, strict=True)], names=_PRUNED_NAMES)


def _matrix(col: pa.Array) -> np.ndarray | None:
    """A column of lists of equal length as a matrix; None if they are null."""
    return None if col.null_count else col.flatten().to_numpy(zero_copy_only=False).reshape(len(col), -1)


def _refined(best: _Best, scan: Scan, plan: k.Plan, series: str, rows: pa.RecordBatch, distances) -> tuple[int, int]:
    """Works off candidates of one query and series, lowest bound first; how many fell to the threshold, and how many were computed.

    ``distances`` gives the exact distances of chosen rows under a limit.
    """
    key = scan.key(plan.query_id, series)
    lb, start = rows.column("lb").to_numpy(), rows.column("start").to_numpy()
    order, done = np.argsort(lb, kind="stable"), 0
    for a in range(0, len(order), max(1, scan.capacity)):
        part = order[a : a + max(1, scan.capacity)]
        limit = best.threshold(key)
        part = part[lb[part] <= k.slack(limit)]
        if not len(part):
            break  # all later bounds are higher
        done += len(part)
        best.offer(key, series, start[part], distances(part, limit))
    return len(order) - done, done


class _Refiner:
    """Works off batches of candidates that bring their points."""

    def __init__(self, scan: Scan):
        self.scan, self.best, self.by_id, self.tally = scan, _Best(scan), {p.query_id: p for p in scan.plans}, {}

    def take(self, batch: pa.RecordBatch) -> dict:
        """The thresholds that hold after the batch, of those that it could change."""
        now: dict = {}
        if not batch.num_rows:
            return now
        query, series = batch.column("query_id").dictionary_encode(), batch.column("series_id").dictionary_encode()
        code = query.indices.to_numpy().astype(np.int64) * len(series.dictionary) + series.indices.to_numpy()
        for c in np.unique(code).tolist():
            plan, name = self.by_id[query.dictionary[c // len(series.dictionary)].as_py()], series.dictionary[c % len(series.dictionary)].as_py()
            rows = batch.take(pa.array(np.flatnonzero(code == c)))
            points, parts, side = _matrix(rows.column("points")), _matrix(rows.column("contrib")), rows.column("by_query").to_numpy(zero_copy_only=False)
            w = k.zscore(points) if plan.norm == "z" else points

            def distances(at, limit, w=w, parts=parts, side=side, plan=plan):
                d = np.full(len(at), np.inf)
                for own, name in ((np.flatnonzero(~side[at]), "window"), (np.flatnonzero(side[at]), "query")):
                    if len(own):
                        d[own] = k.warp_batch(w[at[own]], plan.q, plan.cost, plan.band, limit if np.isfinite(limit) else None, parts[at[own]], name)
                return d

            pruned, done = _refined(self.best, self.scan, plan, name, rows, distances)
            old = self.tally.get((plan.query_id, name), (0, 0))
            self.tally[plan.query_id, name] = (old[0] + pruned, old[1] + done)
            key = self.scan.key(plan.query_id, name)
            now[key] = self.best.threshold(key)
        return now

    def rows(self) -> pa.RecordBatch:
        return _refined_rows(self.best, self.scan, self.tally)


def _refine_points(batches, scan: Scan):
    """Exact distances of candidates that bring their points."""
    side = _Refiner(scan)
    for batch in batches:
        side.take(batch)
    yield side.rows()


def _refined_rows(best: _Best, scan: Scan, tally: dict) -> pa.RecordBatch:
    rows = [(q, s, -1, None, None, stage, n) for (q, s), both in tally.items() for stage, n in zip(("requeue_pruned", "exact"), both, strict=True)]
    rows += [(key[0] if scan.scope == "series" else key, series, -1, at, d, None, None) for key, (d, series, at) in best.found.items()]
    return _batch(rows)


def _refine_block(scan: Scan, candidates: pa.Table, block: pa.Table) -> pa.Table:
    """Exact distances of one block's candidates, whose windows are taken from the block."""
    best, tally = _Best(scan), {}
    if not len(candidates) or not len(block):
        return pa.Table.from_batches([_batch([])])
    vals, first = block.column("vals")[0].values.to_numpy(zero_copy_only=False), block.column("first_pos")[0].as_py()
    rows = pa.concat_batches(candidates.to_batches())
    name, ids = rows.column("series_id")[0].as_py(), rows.column("query_id")
    for plan in scan.plans:
        own = rows.filter(pa.compute.equal(ids, plan.query_id))
        if own.num_rows:
            windows = k.Windows.of(vals, plan.n, len(vals), plan.norm)
            at, parts, side = own.column("start").to_numpy() - first, _matrix(own.column("contrib")), own.column("by_query").to_numpy(zero_copy_only=False)
            tally[plan.query_id, name] = _refined(best, scan, plan, name, own, lambda i, limit: exact(windows, plan, at[i], limit, None if parts is None else parts[i], None if parts is None else side[i]))  # noqa: B023
    return pa.Table.from_batches([_refined_rows(best, scan, tally)])


def queued(blocks: DataFrame, queries, *, capacity=2400, cascade=Cascade(), chunk=2400, refine: str | None = "fused", payload="points", on_full="inline", max_candidates=1 << 20, queue_order="arrival", refiners=8, seeds=4, wave_blocks=None, busy=None, scope="query", limits=None, **profile) -> SearchResult:
    """Pruning fills a bounded queue; full queues are refined as batches; the closer of both sides wins.

    fused: the pruning task refines its own queue.  exchange: two sides work at the same time.  The pruning side takes the blocks
    wave by wave (``wave_blocks`` block ids of a series) and hands each wave's candidates over as one batch; the refining side, ``refiners``
    tasks, works a batch off while the next wave is pruned under the threshold known by then.  A wave may queue ``max_candidates`` a task.
    Where a queue is full, or a batch is ready while the refining side is still busy with the one before, ``on_full`` decides:
    the pruning side computes these candidates itself (inline), stops until the other side is free (wait), or goes on and leaves
    them in storage for one later batch (spill).

    Waiting takes no job for each full queue, if queues are small: tasks come back after the first and after the second one, so that thresholds are exchanged, and
    then fill twice as many each time, which a refining side of their own works off.  ``busy`` (a function of the number of the wave) takes the place of looking at the other
    side, for tests.  ``payload``: candidates bring their points and the bound's parts (points), or are looked up in their
    block, with the parts (contrib) or without (ref).  refine=None lets the planner choose.
    """
    scan = Scan(plans_of(queries, **profile), cascade, chunk, dict(limits or {}), scope, capacity=capacity, reorder=queue_order == "lb")
    if refine is None:
        refine = _by_planner(blocks, scan.plans).refine
    if refine == "fused":
        return _result(_run(blocks, scan, _queued), "queued_fused", scan)
    known = dict(scan.limits) if scan.limits or not seeds else _seed(blocks, scan, seeds)
    context, held, raws = blocks.sparkSession.sparkContext, [], []
    later: list[DataFrame] = []  # batches in storage

    def refined(batch: DataFrame, limits: dict) -> DataFrame:
        now = context.broadcast(replace(scan, limits=limits))
        if payload == "points":
            got = batch.repartition(refiners).mapInArrow(lambda it: _refine_points(it, now.value), RAW)
        else:
            keys = ["series_id", "portion"]
            # only blocks with candidates move
            own = _columns(blocks).withColumnRenamed("block_id", "portion").join(batch.select(*keys).distinct(), keys, "left_semi")
            left, right = batch.repartition(refiners, *keys), own.repartition(refiners, *keys)
            got = left.groupBy(*keys).cogroup(right.groupBy(*keys)).applyInArrow(lambda c, b: _refine_block(now.value, c, b), RAW)
        return got.persist(StorageLevel.MEMORY_AND_DISK)

    def work(batch: DataFrame, limits: dict) -> dict:
        got = refined(batch, limits)
        held.append(got)
        raws.append(got)
        if scope == "series":
            got.count()  # no threshold comes back
        return _limits(got, scan)

    notes: list[tuple] = []

    def note(stage: str) -> None:
        notes.extend((p.query_id, None, wave, None, None, stage, 1) for p in scan.plans)

    # ``full``: queues that a waiting pruner fills before it comes back; large ones cost more than a job, and go to the refiners at once
    in_task = max_candidates * (16 * max((p.n for p in scan.plans), default=1) + 4096) <= 1 << 26
    todo, wave, running, stopped, full = [(f, f, {}) for f in _waves(blocks, wave_blocks)], 0, None, 0, 1
    with ThreadPoolExecutor(1) as other_side:
        while todo:
            whole_wave, frame, resume = todo.pop(0)
            shared = context.broadcast(replace(scan, limits=known, resume=resume))
            if on_full == "wait":
                pruned = _columns(frame).mapInArrow(lambda it, s=shared, handed=full - 1: _prune_waiting(it, s.value, payload, max_candidates, handed), _PRUNED)
            else:
                pruned = _columns(frame).mapInArrow(lambda it, s=shared: _prune(it, s.value, payload, max_candidates, on_full), _PRUNED)
            pruned = pruned.persist(StorageLevel.MEMORY_AND_DISK)
            held.append(pruned)
            raws.append(pruned.where("lb is null and stage is distinct from 'resume'").select(*_RAW_NAMES))
            known = _lower(known, _limits(raws[-1], scan))
            batch = pruned.where("lb is not null").select("query_id", "series_id", "portion", "start", "lb", "contrib", "by_query", "points")
            some = None
            if on_full == "wait":
                stopped_at = F.collect_list(F.when(F.col("stage") == "resume", F.struct("query_id", "series_id", "portion", "start")))
                some, rows = pruned.agg(F.count("lb"), stopped_at).first()
                stops = {(r.query_id, r.series_id, r.portion): r.start for r in rows}  # of one wave's blocks
                if stops:
                    # the first two exchange what the first full queues of all tasks hold, where thresholds fall most
                    stopped += 1
                    full = 1 << max(0, stopped - 1) if in_task else 1
                    ids = sorted({b for _, _, b in stops})
                    # what wasn't stopped is done: it goes on after its last window
                    every = {(p.query_id, s, b): stops.get((p.query_id, s, b), np.iinfo(np.int64).max // 2) for p in scan.plans for _, s, b in stops}
                    # from the whole wave each time, so that plans don't grow with the number of stops
                    todo.insert(0, (whole_wave, whole_wave.where(F.col("block_id").isin(ids)).join(F.broadcast(_pairs_frame(blocks, stops)), ["series_id", "block_id"], "left_semi"), every))
            is_busy = running is not None and (busy(wave) if busy else not running.done())
            if batch.limit(1).count() if some is None else some:
                if is_busy and on_full == "inline":
                    note("inline_batches")
                    known = _lower(known, work(batch, known))
                elif is_busy and on_full == "spill":
                    note("spilled_batches")
                    later.append(batch)
                else:
                    if running is not None:
                        if is_busy:
                            note("waits")
                        known = _lower(known, running.result())
                    note("flushes")
                    while later:
                        batch = batch.unionByName(later.pop())
                    running = other_side.submit(work, batch, dict(known))
            wave += 1
        if running is not None:
            known = _lower(known, running.result())
        if later:
            note("flushes")
            batch = later.pop()
            while later:
                batch = batch.unionByName(later.pop())
            work(batch, known)
    raws.append(blocks.sparkSession.createDataFrame(notes, RAW))
    raw = raws[0]
    for more in raws[1:]:
        raw = raw.unionByName(more)
    return _result(raw, "queued_exchange", scan, held)


def _pairs_frame(blocks: DataFrame, stops: dict) -> DataFrame:
    return blocks.sparkSession.createDataFrame(sorted({(s, b) for _, s, b in stops}), "series_id string, block_id long")


def best(blocks: DataFrame, queries, **options) -> SearchResult:
    """The search that the planner takes for these sizes."""
    choice = _by_planner(blocks, plans_of(queries, **{o: v for o, v in options.items() if o in ("cost", "band", "norm", "program")}))
    return queued(blocks, queries, refine=choice.refine, capacity=choice.queue, **options)


def measured(blocks: DataFrame, queries, **profile) -> DataFrame:
    """query_id, series_id, start, distance, endpoints, envelope, swapped: every window's exact distance and its bounds, none of which depends on
    where blocks end."""
    scan = Scan(plans_of(queries, **profile), chunk=_MOST)
    schema = "query_id string, series_id string, start bigint, distance double, " + ", ".join(f"{s} double" for s in STAGES)
    shared = blocks.sparkSession.sparkContext.broadcast(scan)
    return _columns(blocks).mapInArrow(lambda it: _measured(it, shared.value), schema)


def _measured(batches, scan: Scan):
    for block in _blocks_of(batches, scan):
        for plan in scan.plans:
            windows = k.Windows.of(block.vals, plan.n, block.own, plan.norm)
            for a in range(0, windows.count, scan.chunk):
                w = windows.lanes(a, min(a + scan.chunk, windows.count))
                lower, upper = k.envelope(w, plan.r)
                values = [k.warp_batch(w, plan.q, plan.cost, plan.band), k.endpoints(w, plan.q, plan.cost), k.outside(w, plan.lower, plan.upper, plan.cost).sum(1), k.outside(plan.q, lower, upper, plan.cost).sum(1)]
                names = [pa.repeat(pa.scalar(x, pa.string()), len(w)) for x in (plan.query_id, block.series)]
                yield pa.RecordBatch.from_arrays([*names, pa.array(block.first + a + np.arange(len(w))), *map(pa.array, values)], names=["query_id", "series_id", "start", "distance", *STAGES])


# ---- beyond the single best match --------------------------------------------------------------


def _everything(blocks: DataFrame, plans: list, limits: dict, cascade=Cascade(), chunk=2400) -> DataFrame:
    scan = Scan(plans, cascade, chunk, everything=limits)
    length = F.create_map(*[F.lit(x) for p in plans for x in (p.query_id, p.n)]) if plans else F.lit(None).cast("map<string,int>")
    return _run(blocks, scan).where("start is not null").select("query_id", "series_id", "start", F.element_at(length, F.col("query_id")).alias("length"), "distance")


def within(blocks: DataFrame, queries, eps: float, *, cascade=Cascade(), chunk=2400, **profile) -> DataFrame:
    """Every window at distance eps or less: query_id, series_id, start, length, distance."""
    plans = plans_of(queries, **profile)
    return _everything(blocks, plans, {p.query_id: float(eps) for p in plans}, cascade, chunk)


def ties(blocks: DataFrame, queries, *, cascade=Cascade(), chunk=2400, **profile) -> DataFrame:
    """Every window that is as close as the closest one of its query: one search, and one scan with a threshold for each query."""
    closest_of = {r.query_id: r.distance for r in portioned(blocks, queries, cascade=cascade, chunk=chunk, **profile).matches.collect()}
    return _everything(blocks, plans_of(queries, **profile), closest_of, cascade, chunk)


def local_best(blocks: DataFrame, queries, eps: float, radius: int | None = None, **options) -> DataFrame:
    """Windows closer than eps and closest (then first) among their neighbours within radius (default: the query's n - 1)."""
    found = within(blocks, queries, eps, **options).where(F.col("distance") < eps)
    reach = F.col("length") - 1 if radius is None else F.lit(max(0, radius))
    # in units of a little over the reach, neighbours are less than 1 apart whatever the query's length
    scaled = found.withColumn("_at", F.col("start") / (reach + 0.5))
    near = Window.partitionBy("query_id", "series_id").orderBy("_at").rangeBetween(-1, 1)
    return scaled.withColumn("_m", F.min(F.struct("distance", "start")).over(near)).where(F.col("_m.start") == F.col("start")).drop("_m", "_at")


def top_k(blocks: DataFrame, queries, count: int, exclusion: int = 0, *, bsf="seeded", cascade=Cascade(), chunk=2400, **profile) -> DataFrame:
    """The count closest windows whose starts are more than exclusion apart: one search a rank, earlier ones banned."""
    scan = Scan(plans_of(queries, **profile), cascade, chunk)
    banned, rows = [], []
    for rank in range(1, count + 1):
        now = replace(scan, banned=tuple(banned))
        if bsf == "seeded":
            now = replace(now, limits=_seed(blocks, now, 4))
        found = _result(_run(blocks, now), "top_k", now).matches.collect()
        for r in found:
            rows.append((r.query_id, r.series_id, r.start, r.length, r.distance, rank))
            banned.append((r.query_id, r.series_id, r.start - exclusion, r.start + exclusion))
        if not found:
            break
    return blocks.sparkSession.createDataFrame(rows, "query_id string, series_id string, start long, length int, distance double, rank int")


def whole(vectors: DataFrame, queries, *, scope="query", **options) -> SearchResult:
    """Nearest whole series: ``vectors`` has series_id and vals, of the queries' length."""
    blocks = vectors.select("series_id", F.lit(0).cast("long").alias("block_id"), F.lit(1).cast("long").alias("first_pos"), F.lit(1).alias("n_own"), F.col("vals").cast("array<double>").alias("vals"))
    return portioned(blocks, queries, bsf="shared", scope=scope, **options)
