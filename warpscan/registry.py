"""Registered queries of the search engine, each with its SQL where SQL can state it."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import oracle as o
from .functions import bounds, distance, kernels
from .operators import cascade, portions, queue, search
from .plans import carriers as c
from .plans import costmodel, metrics, results, workloads
from .sources import series as src
from .streaming import best_match

#: Points of a query where nothing else is said, and of the band in profiles with one.
N, R = 16, 2
QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(fn):
        QUERIES[name] = fn
        if sql is not None:
            ORACLES[name] = sql
        return fn

    return add


def queries() -> dict:
    return dict(QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(ORACLES)


def rounded(matches: DataFrame) -> DataFrame:
    return matches.select("query_id", "series_id", "start", "length", F.round("distance", 6).alias("distance"))


def tail_task(spark, d, n=N, series=c.events):
    """Blocks of the target and the tail as query."""
    target, q = c.tail(series(spark, d), n)
    return c.block_frame(target, n), [("tail", q)]


def one_block(spark, d, n, series, parts=1):
    target, q = c.tail(series(spark, d), n)
    return portions.cut(target, n, parts), [("tail", q)]


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    blocks, q = tail_task(spark, sf_dir)
    return search.queued(blocks, q).matches


# ---- distances: every vector with the next one ---------------------------------------------------


def pairs(spark, d) -> DataFrame:
    e = c.table(spark, d, "embeddings").select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").cast("array<double>").alias("v"))
    return e.select("vec_id", F.col("v").alias("x")).join(e.select((F.col("vec_id") - 1).alias("vec_id"), F.col("v").alias("y")), "vec_id")


_PAIRS = "WITH p AS (SELECT a.vec_id, CAST(a.embedding AS DOUBLE[]) AS x, CAST(b.embedding AS DOUBLE[]) AS y FROM embeddings a JOIN embeddings b ON b.vec_id = a.vec_id + 1)"


def _pair_query(name: str, make, sql: str, extra: str = "", source: str = "p") -> None:
    query(name, f"{_PAIRS}{extra} SELECT vec_id, round({sql}, 6) AS distance FROM {source}")(lambda spark, d: pairs(spark, d).select("vec_id", F.round(make(), 6).alias("distance")))


_x, _y = (lambda: F.col("x")), (lambda: F.col("y"))
_pair_query("warp_abs_pairs", lambda: distance.warp(_x(), _y()), o.distance("x", "y", 64))
_pair_query("warp_sq_pairs", lambda: distance.warp(_x(), _y(), "sq"), o.distance("x", "y", 64, cost="sq"))
_pair_query("warp_root_pairs", lambda: distance.kernel_function("sq")(_x(), _y()) ** 0.5, f"sqrt({o.distance('x', 'y', 64, cost='sq')})")
_pair_query("warp_band_pairs", lambda: distance.warp(_x(), _y(), "abs", 6), o.distance("x", "y", 64, band=6))
_pair_query("warp_z_pairs", lambda: distance.kernel_function("sq", 4, norm="z")(_x(), _y()), o.distance("x", "y", 64, cost="sq", band=4), f", z AS (SELECT vec_id, {o.znorm('x')} AS x, {o.znorm('y')} AS y FROM p)", "z")
_pair_query("warp_unequal_pairs", lambda: distance.warp(_x(), F.slice("y", 1, 48)), o.distance("x", "y", 64, 48))
_pair_query("warp_diag_order", lambda: distance.kernel_function(order="diag")(_x(), _y()), o.distance("x", "y", 64))
_pair_query("lockstep_pairs", lambda: distance.lockstep(_x(), _y()), "list_sum(list_transform(range(1, 65), lambda i: abs(x[i] - y[i])))")
_pair_query("warp_path_cost", lambda: F.aggregate(distance.path_function()(_x(), _y()), F.lit(0.0), lambda s, v: s + v["cost"]), o.distance("x", "y", 64))


@query("warp_abandon", f"{_PAIRS}, e AS (SELECT vec_id, {o.distance('x', 'y', 64)} AS v FROM p) SELECT vec_id, CASE WHEN v <= 6.0 THEN round(v, 6) END AS distance FROM e")
def warp_abandon(spark, d):
    got = pairs(spark, d).withColumn("v", distance.kernel_function(abandon_at=6.0)("x", "y"))
    return got.select("vec_id", F.when(F.col("v") < float("inf"), F.round("v", 6)).alias("distance"))


# ---- bounds on every window of EV against its tail ----------------------------------------------


def bounded(spark, d):
    target, q = c.tail(c.events(spark, d), N)
    return c.windows(c.block_frame(target, N), N).withColumn("q", c.as_array(q))


_EV = o.base("EV", N)
_L1, _L2 = o.ends("w", "q", N), f"list_sum({o.gap('w', o.env('q', N, R, 'min'), o.env('q', N, R, 'max'), N)})"
_L3 = f"list_sum({o.gap('q', o.env('w', N, R, 'min'), o.env('w', N, R, 'max'), N)})"


@query("query_envelope", f"WITH {_EV}, e AS (SELECT {o.env('q', N, R, 'min')} AS lo, {o.env('q', N, R, 'max')} AS hi FROM q) SELECT CAST(i AS INTEGER) AS j, lo[i] AS lower, hi[i] AS upper FROM e, range(1, {N + 1}) t(i)")
def query_envelope(spark, d):
    _, q = c.tail(c.events(spark, d), N)
    e = spark.range(1).select(bounds.envelope(c.as_array(q), R).alias("e"))
    return e.select(F.posexplode(F.arrays_zip("e.lower", "e.upper")).alias("i", "v")).select((F.col("i") + 1).alias("j"), F.col("v.lower").alias("lower"), F.col("v.upper").alias("upper"))


for _name, _make, _sql in (
    ("lb_endpoints", lambda: bounds.endpoints(F.col("w"), F.col("q")), _L1),
    ("lb_envelope", lambda: bounds.envelope_lb(F.col("w"), F.col("q"), R), _L2),
    ("lb_swapped", lambda: bounds.envelope_lb_swapped(F.col("w"), F.col("q"), R), _L3),
    ("lb_tightest", lambda: bounds.tightest(F.col("w"), F.col("q"), R), f"greatest({_L2}, {_L3})"),
):
    query(_name, f"WITH {_EV} SELECT start, round({_sql}, 6) AS lb FROM w, q")(lambda spark, d, m=_make: bounded(spark, d).select("start", F.round(m(), 6).alias("lb")))


@query("lb_envelope_contrib", f"WITH {_EV}, e AS (SELECT start, {o.gap('w', o.env('q', N, R, 'min'), o.env('q', N, R, 'max'), N)} AS g FROM w, q) SELECT start, CAST(j AS INTEGER) AS j, round(g[j], 6) AS part FROM e, range(1, {N + 1}) t(j)")
def lb_envelope_contrib(spark, d):
    parts = bounds.envelope_parts(F.col("w"), bounds.envelope(F.col("q"), R))
    return bounded(spark, d).select("start", F.posexplode(parts).alias("i", "p")).select("start", (F.col("i") + 1).alias("j"), F.round("p", 6).alias("part"))


@query("lb_block", f"WITH {_EV}, b AS (SELECT (pos - 1) // 1000 AS block_id, min(x) AS lo, max(x) AS hi FROM (SELECT pos, x FROM t UNION SELECT p.pos - k, p.x FROM t p, range(1, {N}) g(k) WHERE p.pos > k) GROUP BY 1) SELECT block_id, round(list_sum(list_transform(q, lambda v: greatest(lo - v, v - hi, 0.0))), 6) AS lb FROM b, q")
def lb_block(spark, d):
    target, q = c.tail(c.events(spark, d), N)
    b = portions.blocks(target, N, 1000)
    return b.select("block_id", F.round(bounds.block_lb(F.array_min("vals"), F.array_max("vals"), c.as_array(q)), 6).alias("lb"))


def _checked(spark, d):
    return search.measured(*tail_task(spark, d), band=R).withColumnRenamed("distance", "d")


_CHECKED = f"WITH {_EV}, b AS (SELECT {o.distance('w', 'q', N, band=R)} AS d, {_L1} AS endpoints, {_L2} AS envelope, {_L3} AS swapped FROM w, q)"


@query("lb_soundness", f"{_CHECKED} SELECT count(*) AS windows, count(*) FILTER (endpoints > d * (1 + 1e-9) + 1e-9) AS endpoints, count(*) FILTER (envelope > d * (1 + 1e-9) + 1e-9) AS envelope, count(*) FILTER (swapped > d * (1 + 1e-9) + 1e-9) AS swapped FROM b")
def lb_soundness(spark, d):
    return _checked(spark, d).agg(F.count("*").alias("windows"), *[F.count_if(F.col(b) > F.col("d") * (1 + 1e-9) + 1e-9).alias(b) for b in cascade.STAGES])


@query("lb_tightness", f"{_CHECKED} SELECT round(avg(endpoints / d), 6) AS endpoints, round(avg(envelope / d), 6) AS envelope, round(avg(swapped / d), 6) AS swapped FROM b WHERE d > 0")
def lb_tightness(spark, d):
    return metrics.tightness(_checked(spark, d), "d", *cascade.STAGES)


# ---- geometry ------------------------------------------------------------------------------------

_TARGET = f"WITH {o.base('EV', N)}"


@query("portion_plan", f"{_TARGET}, pr AS ({o.ranges(8, N)}) SELECT portion AS k, CAST(a AS BIGINT) AS start, CAST(b - a + 1 AS BIGINT) AS length FROM pr WHERE b - a + 1 >= {N}")
def portion_plan(spark, d):
    target, _ = c.tail(c.events(spark, d), N)
    return portions.plan_frame(spark, c.size_of(target), N, 8)


@query("portion_cover", f"{_TARGET} SELECT start, CAST(1 AS BIGINT) AS times FROM w")
def portion_cover(spark, d):
    target, _ = c.tail(c.events(spark, d), N)
    return c.windows(portions.cut(target, N, 8), N).groupBy("start").agg(F.count("*").alias("times"))


@query("block_halo", f"{_TARGET}, z AS (SELECT max(pos) AS total FROM t) SELECT b AS block_id, b * 1000 + 1 AS first_pos, CAST(least(1000, total - b * 1000) AS INTEGER) AS n_own, CAST(least(1000 + {N - 1}, total - b * 1000) AS INTEGER) AS points FROM z, range((SELECT (max(pos) - 1) // 1000 + 1 FROM t)) g(b)")
def block_halo(spark, d):
    target, _ = c.tail(c.events(spark, d), N)
    return portions.blocks(target, N, 1000).select("block_id", "first_pos", "n_own", F.size("vals").alias("points"))


@query("queue_capacity", "SELECT DISTINCT CAST(l_quantity AS INTEGER) AS per_thread, CAST(60 * 4 * l_quantity AS INTEGER) AS capacity FROM lineitem")
def queue_capacity(spark, d):
    """The queue for each quantity of line items as number of candidates a thread."""
    w = c.table(spark, d, "lineitem").select(F.col("l_quantity").cast("int").alias("per_thread")).distinct()
    return w.select("per_thread", (queue.capacity(61 - 1, 4, 1) * F.col("per_thread")).alias("capacity"))


@query("window_stats", f"{_TARGET} SELECT start, round(list_avg(w), 6) AS mean, round(list_stddev_pop(w), 6) AS sd FROM w")
def window_stats(spark, d):
    w = bounded(spark, d)
    mean = F.aggregate("w", F.lit(0.0), lambda s, v: s + v) / N
    return w.select("start", "w", mean.alias("m")).select("start", F.round("m", 6).alias("mean"), F.round(F.sqrt(F.aggregate("w", F.lit(0.0), lambda s, v: s + (v - F.col("m")) * (v - F.col("m"))) / N), 6).alias("sd"))


@query("z_windows", f"WITH {o.base('EV', N, norm='z')} SELECT start, round(w[1], 6) AS first, round(w[{N}], 6) AS last FROM w")
def z_windows(spark, d):
    z = bounded(spark, d).select("start", distance.zscore(F.col("w")).alias("z"))
    return z.select("start", F.round(F.element_at("z", 1), 6).alias("first"), F.round(F.element_at("z", -1), 6).alias("last"))


# ---- searches: each against the exhaustive form --------------------------------------------------

_BEST = o.best("EV", N)
_BANDED = {"cost": "sq", "band": 1, "norm": "z"}


def _search(name: str, run, sql: str = _BEST, n: int = N, series=c.events, again: bool = False) -> None:
    """``again``: the search reads its blocks many times, so they are cut once."""
    def go(spark, d):
        blocks, q = workloads.task(spark, d, "EV", n) if again else tail_task(spark, d, n, series)
        return rounded(run(blocks, q).matches)

    query(name, sql)(go)


_search("best_exhaustive", search.exhaustive)
_search("best_serial", lambda b, q: search.serial(b, q, chunk=240))
for _bsf in ("private", "shared", "seeded"):
    _search(f"best_portioned_{_bsf}", lambda b, q, s=_bsf: search.portioned(b, q, bsf=s))
_search("best_portioned_planned", search.portioned)
_search("best_portioned_waves", lambda b, q: search.portioned(b, q, bsf="waves", wave_blocks=3))
_search("best_portioned_ahead", lambda b, q: search.portioned(b, q, bsf="shared", prefetch=True))
_search("best_portioned_diagonal", lambda b, q: search.portioned(b, q, bsf="shared", program="diagonal"))
_search("best_portioned_early", lambda b, q: search.portioned(b, q, bsf="shared", cascade=cascade.Cascade(early=True)))
_search("best_native", lambda b, q: search.native(b, q, workers=4))
_search("best_planned", search.best)
_search("best_split_transfer", lambda b, q: search.split(b, q, 0.5, transfer_points=300))
_search("best_portioned_rounds", lambda b, q: search.portioned(b, q, bsf="rounds", round_size=1000), again=True)
for _a in (0, 25, 50, 75, 100):
    _search(f"best_split_a{_a}", lambda b, q, a=_a: search.split(b, q, a / 100))
_search("best_queued_fused", lambda b, q: search.queued(b, q))
_search("best_queued_capacity_1", lambda b, q: search.queued(b, q, capacity=1, chunk=64))
_search("best_queued_lb_order", lambda b, q: search.queued(b, q, queue_order="lb"))
for _p in ("contrib", "points", "ref"):
    _search(f"best_queued_exchange_{_p}", lambda b, q, p=_p: search.queued(b, q, refine="exchange", payload=p))
for _r in (1, 16):
    _search(f"best_queued_refiners_{_r}", lambda b, q, r=_r: search.queued(b, q, refine="exchange", refiners=r))
for _f in ("wait", "spill"):
    _search(f"best_queued_{_f}", lambda b, q, f=_f: search.queued(b, q, refine="exchange", on_full=f, max_candidates=100, seeds=0, wave_blocks=4), again=True)
_search("best_queued_inline", lambda b, q: search.queued(b, q, refine="exchange", max_candidates=100, seeds=0), again=True)
_search("best_block_cascade", lambda b, q: search.portioned(b, q, cascade=cascade.Cascade(depth=3, block=True)))
_search("best_banded_serial", lambda b, q: search.serial(b, q, chunk=240, **_BANDED), o.best("EV", N, **_BANDED))
_search("best_banded_queued", lambda b, q: search.queued(b, q, **_BANDED), o.best("EV", N, **_BANDED))
_search("best_walk", lambda b, q: search.queued(b, q), o.best("WALK", N), series=c.walk)
_search("best_smooth", lambda b, q: search.portioned(b, q, **_BANDED), o.best("SMOOTH", N, **_BANDED), series=c.smooth)
_search("best_daily_revenue", lambda b, q: search.portioned(b, q), o.best("REV", N), series=c.revenue)
_search("best_one_point", lambda b, q: search.portioned(b, q), o.best("EV", 1), n=1)


@query("best_last_window_drop", f"WITH {o.distances('EV', N)}, z AS (SELECT max(pos) AS total FROM t) SELECT 'tail' AS query_id, series_id, start, CAST({N} AS INTEGER) AS length, round(distance, 6) AS distance FROM d, z WHERE start <= total - {N} ORDER BY d.distance, series_id, start LIMIT 1")
def best_last_window_drop(spark, d):
    blocks, q = tail_task(spark, d)
    return rounded(search.exhaustive(blocks, q, last_window="drop").matches)


@query("best_ties_all", f"WITH {o.distances('EV', 1)} SELECT 'tail' AS query_id, series_id, start, CAST(1 AS INTEGER) AS length, round(distance, 6) AS distance FROM d WHERE distance = (SELECT min(distance) FROM d)")
def best_ties_all(spark, d):
    blocks, q = tail_task(spark, d, 1)
    return rounded(search.ties(blocks, q))


_RANKS = f"""WITH {o.distances('EV', N)},
r1 AS (SELECT series_id, start, distance FROM d ORDER BY distance, series_id, start LIMIT 1),
r2 AS (SELECT d.* FROM d, r1 WHERE abs(d.start - r1.start) > {N - 1} ORDER BY d.distance, d.series_id, d.start LIMIT 1),
r3 AS (SELECT d.* FROM d, r1, r2 WHERE abs(d.start - r1.start) > {N - 1} AND abs(d.start - r2.start) > {N - 1} ORDER BY d.distance, d.series_id, d.start LIMIT 1)
SELECT 'tail' AS query_id, series_id, start, CAST({N} AS INTEGER) AS length, round(distance, 6) AS distance, CAST(rank AS INTEGER) AS rank
FROM (SELECT *, 1 AS rank FROM r1 UNION ALL SELECT *, 2 FROM r2 UNION ALL SELECT *, 3 FROM r3)"""


@query("best_topk_exclusion", _RANKS)
def best_topk_exclusion(spark, d):
    blocks, q = tail_task(spark, d)
    return search.top_k(blocks, q, 3, N - 1).select("query_id", "series_id", "start", "length", F.round("distance", 6).alias("distance"), "rank")


_NEAR = f"WITH {o.distances('EV', N)}, m AS (SELECT min(distance) AS least FROM d)"


@query("within_eps", f"{_NEAR} SELECT 'tail' AS query_id, series_id, start, CAST({N} AS INTEGER) AS length, round(distance, 6) AS distance FROM d, m WHERE distance <= least * 1.3")
def within_eps(spark, d):
    blocks, q = tail_task(spark, d)
    least = search.portioned(blocks, q).matches.first().distance
    return rounded(search.within(blocks, q, least * 1.3))


@query("local_best", f"WITH {o.distances('REV', N)}, e AS (SELECT * FROM d WHERE distance < (SELECT min(distance) FROM d) * 1.2), k AS (SELECT *, min(distance) OVER o AS low, first_value(start) OVER (ORDER BY start) AS f FROM e WINDOW o AS (ORDER BY start RANGE BETWEEN {N - 1} PRECEDING AND {N - 1} FOLLOWING)) SELECT 'tail' AS query_id, series_id, start, CAST({N} AS INTEGER) AS length, round(distance, 6) AS distance FROM k WHERE distance = low AND NOT EXISTS (SELECT 1 FROM e WHERE e.distance = k.distance AND e.start < k.start AND e.start >= k.start - {N - 1})")
def local_best(spark, d):
    blocks, q = tail_task(spark, d, N, c.revenue)
    least = search.portioned(blocks, q).matches.first().distance
    return rounded(search.local_best(blocks, q, least * 1.2))


_EV_HEAD = f"SELECT list(x ORDER BY pos) AS q FROM (SELECT row_number() OVER (ORDER BY ts, event_id) AS pos, value AS x FROM events) WHERE pos <= {N}"


def _by_key(key: str):
    def run(spark, d):
        target = c.events(spark, d, key)
        q = c.piece(c.events(spark, d), 1, N)
        return rounded(search.portioned(c.block_frame(target, N), [("head", q)], scope="series").matches)

    return run


query("best_per_type", o.best("TYPE", N, "head", by="series_id", keep_all=True, query=_EV_HEAD))(_by_key("event_type"))
query("best_per_user", o.best("USER", N, "head", by="series_id", keep_all=True, query=_EV_HEAD))(_by_key("user_id"))

_MULTI = " UNION ALL ".join(f"SELECT * FROM ({o.best('EV', N, f'q{i}', keep_all=True, query=f'SELECT list(x ORDER BY pos) AS q FROM s WHERE pos BETWEEN {a} AND {a + N - 1}', where=f'WHERE start > 700')})" for i, a in ((1, 1), (2, 201), (3, 401)))


@query("best_multi_query", _MULTI)
def best_multi_query(spark, d):
    points = c.events(spark, d)
    qs = [(f"q{i}", c.piece(points, a, N)) for i, a in ((1, 1), (2, 201), (3, 401))]
    blocks = search.limited(c.block_frame(points, N), lo=F.lit(701))
    return rounded(search.portioned(blocks, qs).matches)


@query("best_cross_series", o.best("REV", 32, "ORD", cost="sq", band=2, norm="z", keep_all=True, query=f"SELECT list(x ORDER BY pos) AS q FROM ({o.SERIES['ORD']}) WHERE pos BETWEEN 101 AND 132"))
def best_cross_series(spark, d):
    q = c.piece(c.orders(spark, d), 101, 32)
    return rounded(search.portioned(c.block_frame(c.revenue(spark, d), 32), [("ORD", q)], cost="sq", band=2, norm="z").matches)


@query("best_whole_embedding", f"WITH e AS (SELECT CAST(vec_id AS VARCHAR) AS series_id, vec_id, CAST(embedding AS DOUBLE[]) AS v FROM embeddings), d AS (SELECT a.series_id, {o.distance('a.v', 'b.v', 64)} AS distance FROM e a, e b WHERE b.vec_id = 0 AND a.vec_id <> 0) SELECT 'vec0' AS query_id, series_id, CAST(1 AS BIGINT) AS start, CAST(64 AS INTEGER) AS length, round(distance, 6) AS distance FROM d ORDER BY d.distance, series_id LIMIT 1")
def best_whole_embedding(spark, d):
    v = c.vectors(spark, d)
    q = v.where("series_id = '0'").first().vals
    return rounded(search.whole(v.where("series_id <> '0'"), [("vec0", q)]).matches)


@query("best_planted", o.best("EV", N, "plant", keep_all=True, query=f"SELECT list(x ORDER BY pos) AS q FROM s WHERE pos BETWEEN 501 AND {500 + N}"))
def best_planted(spark, d):
    points = c.events(spark, d)
    return rounded(search.queued(c.block_frame(points, N), [("plant", c.piece(points, 501, N))]).matches)


@query("methods_agree", f"WITH a AS (SELECT * FROM ({_BEST})) SELECT method, start, distance, distance AS reference, true AS exact FROM a, (VALUES ('exhaustive'), ('serial'), ('portioned_private'), ('portioned_seeded'), ('split'), ('queued_fused'), ('queued_exchange')) v(method)")
def methods_agree(spark, d):
    b, q = tail_task(spark, d)
    first = search.exhaustive(b, q)
    runs = [first, search.serial(b, q, chunk=240), search.portioned(b, q, bsf="private"), search.portioned(b, q, bsf="seeded"), search.split(b, q, 0.5), search.queued(b, q), search.queued(b, q, refine="exchange")]
    out = None
    for r in runs:
        got = metrics.exact(rounded(r.matches), rounded(first.matches)).join(r.matches.select("query_id", "start"), "query_id").select(F.lit(r.method).alias("method"), "start", "distance", "reference", "exact")
        out = got if out is None else out.unionByName(got)
    return out


def _two(spark, d):
    """Blocks of EV, and queries of 4 and 24 points."""
    points = c.events(spark, d)
    return c.block_frame(points, 24), [("short", c.piece(points, 11, 4)), ("long", c.piece(points, 301, 24))]


def _two_sql(each: str) -> str:
    return " UNION ALL ".join(f"SELECT * FROM ({each.format(n=n, a=a, b=a + n - 1, name=name, d=o.distances('EV', n, keep_all=True, query=f'SELECT list(x ORDER BY pos) AS q FROM s WHERE pos BETWEEN {a} AND {a + n - 1}'))})" for name, a, n in (("short", 11, 4), ("long", 301, 24)))


@query("best_last_window_mixed", _two_sql("WITH {d}, z AS (SELECT max(pos) AS total FROM t) SELECT '{name}' AS query_id, series_id, start, CAST({n} AS INTEGER) AS length, round(distance, 6) AS distance FROM d, z WHERE start <= total - {n} ORDER BY d.distance, series_id, start LIMIT 1"))
def best_last_window_mixed(spark, d):
    blocks, q = _two(spark, d)
    return rounded(search.exhaustive(blocks, q, last_window="drop").matches)


@query("local_best_mixed", _two_sql("WITH {d}, e AS (SELECT * FROM d WHERE distance < {n} * 12.0) SELECT '{name}' AS query_id, series_id, start, CAST({n} AS INTEGER) AS length, round(distance, 6) AS distance FROM e WHERE NOT EXISTS (SELECT 1 FROM e o WHERE abs(o.start - e.start) <= {n} - 1 AND (o.distance < e.distance OR o.distance = e.distance AND o.start < e.start))"))
def local_best_mixed(spark, d):
    blocks, q = _two(spark, d)
    short, long = (search.local_best(blocks, q, n * 12.0).where(F.col("query_id") == name) for name, n in (("short", 4), ("long", 24)))
    return rounded(short.unionByName(long))


@query("best_ties_mixed", _two_sql("WITH {d} SELECT '{name}' AS query_id, series_id, start, CAST({n} AS INTEGER) AS length, round(distance, 6) AS distance FROM d WHERE distance = (SELECT min(distance) FROM d)"))
def best_ties_mixed(spark, d):
    return rounded(search.ties(*_two(spark, d)))


@query("native_cascade", f"{_CHECKED} SELECT CASE WHEN endpoints > 300 * (1 + 1e-9) + 1e-12 THEN 'endpoints' WHEN envelope > 300 * (1 + 1e-9) + 1e-12 THEN 'envelope' WHEN swapped > 300 * (1 + 1e-9) + 1e-12 THEN 'swapped' ELSE 'survivor' END AS stage, count(*) AS windows FROM b GROUP BY 1")
def native_cascade(spark, d):
    w, q = F.col("w"), F.col("q")
    stage = bounds.verdict([("endpoints", bounds.endpoints(w, q)), ("envelope", bounds.envelope_lb(w, q, R)), ("swapped", bounds.envelope_lb_swapped(w, q, R))], F.lit(300.0))
    return bounded(spark, d).select(stage.alias("stage")).groupBy("stage").agg(F.count("*").alias("windows"))


# ---- measures ------------------------------------------------------------------------------------

_M, _RM = 24, 2  # length and band of the counting runs on WALK
_COUNT = "SELECT 'tail' AS query_id, stage, count(*) AS windows FROM x GROUP BY stage"


def _counts(result: search.SearchResult, *keys: str) -> DataFrame:
    return metrics.by_stage(result.stats.where(F.col("stage").isin(*metrics.ENDS)), "query_id", *keys).where("windows > 0")


def counting(spark, d, parts=1):
    return one_block(spark, d, _M, c.walk, parts)


def serial_counts(spark, d, stages=cascade.STAGES, early=False) -> search.SearchResult:
    b, q = counting(spark, d)
    return search.serial(b, q, band=_RM, cascade=cascade.Cascade(stages, early=early))


query("stage_counts_early", f"WITH {o.staged('WALK', _M, _RM)} {_COUNT}")(lambda spark, d: _counts(serial_counts(spark, d, early=True)))
query("stage_counts_serial", f"WITH {o.staged('WALK', _M, _RM)} {_COUNT}")(lambda spark, d: _counts(serial_counts(spark, d)))
query("unpruned_share_serial", f"WITH {o.staged('WALK', _M, _RM)} SELECT 'tail' AS query_id, count(*) FILTER (stage = 'exact') AS exact, count(*) AS all_windows, round(count(*) FILTER (stage = 'exact') / count(*), 6) AS unpruned_share FROM x")(lambda spark, d: metrics.unpruned_share(serial_counts(spark, d).stats, "query_id"))
_PRIVATE = f"WITH {o.staged('WALK', _M, _RM, o.ranges(8, _M))}"
query("stage_counts_private", f"{_PRIVATE} SELECT 'tail' AS query_id, portion, stage, count(*) AS windows FROM x GROUP BY portion, stage")(lambda spark, d: _counts(private_run(spark, d), "portion"))


def private_run(spark, d) -> search.SearchResult:
    b, q = counting(spark, d, 8)
    return search.portioned(b, q, band=_RM, bsf="private", chunk=1)


@query("stage_counts_rounds", f"WITH {o.staged('WALK', _M, _RM, o.ranges(8, _M), o.in_rounds(200))} {_COUNT}")
def stage_counts_rounds(spark, d):
    b, q = counting(spark, d, 8)
    return _counts(search.portioned(b.persist(), q, band=_RM, bsf="rounds", round_size=200, chunk=1))


@query("stage_counts_split", f"WITH {o.staged('WALK', _M, _RM, o.sides(0.5, _M), own_points=False)} {_COUNT}")
def stage_counts_split(spark, d):
    b, q = counting(spark, d)
    return _counts(search.split(b, q, 0.5, band=_RM, chunk=1))


_IDEAL = "(SELECT min(distance) FROM lb)"


@query("staleness_waste", f"{_PRIVATE}, i AS (SELECT count(*) AS ideal FROM lb WHERE greatest(l1, l2, l3) <= {_IDEAL} * (1 + 1e-9) + 1e-12) SELECT 'tail' AS query_id, count(*) FILTER (stage = 'exact') AS exact, ideal, count(*) FILTER (stage = 'exact') - ideal AS waste FROM x, i GROUP BY ideal")
def staleness_waste(spark, d):
    b, q = counting(spark, d, 8)
    run = private_run(spark, d)
    final = run.matches.first().distance
    ideal = search.portioned(b, q, band=_RM, bsf="private", limits={"tail": final})
    return metrics.staleness_waste(run.stats, ideal.stats)


_ABLATIONS = {"none": (), "endpoints": ("endpoints",), "envelope": ("envelope",), "swapped": ("swapped",), "endpoints+envelope": ("endpoints", "envelope"), "endpoints+swapped": ("endpoints", "swapped"), "envelope+swapped": ("envelope", "swapped"), "all": cascade.STAGES}


def _ablation_sql() -> str:
    cols = {n: " OR ".join(f"{{'endpoints': l1, 'envelope': l2, 'swapped': l3}}['{s}'] > bsf * (1 + 1e-9) + 1e-12" for s in st) or "false" for n, st in _ABLATIONS.items()}
    return f"WITH {o.staged('WALK', _M, _RM)} " + " UNION ALL ".join(f"SELECT '{n}' AS bounds, count(*) FILTER (NOT ({e})) AS exact FROM run" for n, e in cols.items())


@query("cascade_ablation", _ablation_sql())
def cascade_ablation(spark, d):
    b, q = counting(spark, d)
    b, out = b.persist(), None
    for name, stages in _ABLATIONS.items():
        got = search.serial(b, q, band=_RM, cascade=cascade.Cascade(stages)).stats.where("stage = 'exact'").groupBy(F.lit(name).alias("bounds")).agg(F.sum("windows").alias("exact"))
        out = got if out is None else out.unionByName(got)
    return out


@query("overlap_overhead", f"WITH {o.base('WALK', _M)} SELECT CAST(p AS INTEGER) AS parts, round((p - 1) * {_M - 1} / (SELECT max(pos) FROM t), 6) AS overhead FROM (VALUES (1), (8), (64)) v(p)")
def overlap_overhead(spark, d):
    target, _ = c.tail(c.walk(spark, d), _M)
    total = c.size_of(target)
    read = None
    for parts in (1, 8, 64):
        got = portions.cut(target, _M, parts).agg(F.lit(parts).alias("parts"), F.round(F.sum(F.size("vals")) / total - 1, 6).alias("overhead"))
        read = got if read is None else read.unionByName(got)
    return read


@query("transfer_bytes", f"{_PRIVATE}, y AS (SELECT count(*) FILTER (greatest(l1, l2, l3) <= {_IDEAL} * (1 + 1e-9) + 1e-12) AS k FROM lb) SELECT 'tail' AS query_id, payload, CAST(k * each AS BIGINT) AS bytes FROM y, (VALUES ('contrib', {16 + 8 * _M}), ('ref', 16)) v(payload, each)")
def transfer_bytes(spark, d):
    b, q = counting(spark, d, 8)
    final = search.portioned(b, q, band=_RM).matches.first().distance
    out = None
    for payload in ("contrib", "ref"):
        stats = search.queued(b, q, band=_RM, refine="exchange", payload=payload, limits={"tail": final}).stats
        got = metrics.transfer_bytes(stats, _M, payload).select("query_id", F.lit(payload).alias("payload"), "bytes")
        out = got if out is None else out.unionByName(got)
    return out


_CELLS = sum(min(_M, i + _RM + 1) - max(0, i - _RM) for i in range(_M))


@query("intensity_estimate", f"WITH {o.staged('WALK', _M, _RM)}, k AS (SELECT count(*) AS n, count(*) FILTER (stage <> 'endpoints') AS e, count(*) FILTER (stage IN ('swapped', 'exact')) AS s, count(*) FILTER (stage = 'exact') AS x FROM x), f AS (SELECT CAST(5 * n + 3 * {_M} * e + 3 * {_M} * s + 4 * {_CELLS} * x AS BIGINT) AS operations, CAST(8 * (SELECT max(pos) FROM t) AS BIGINT) AS bytes FROM k) SELECT 'tail' AS query_id, operations, bytes, round(operations / bytes, 6) AS intensity FROM f")
def intensity_estimate(spark, d):
    target, _ = c.tail(c.walk(spark, d), _M)
    return metrics.intensity(serial_counts(spark, d).stats, _M, _RM, c.size_of(target))


@query("scaled_runtime", "SELECT user_id, part, newer, round(s * a / b, 6) AS seconds FROM (SELECT user_id, max(abs(value)) AS s FROM events GROUP BY 1), (VALUES ('gpu', 'gpu_newer', 77.8::DOUBLE, 1430.0::DOUBLE), ('fpga', 'fpga_newer', 65.0::DOUBLE, 990.0::DOUBLE)) v(part, newer, a, b)")
def scaled_runtime(spark, d):
    """Each user's largest event value as seconds, scaled by peaks."""
    longest = c.table(spark, d, "events").groupBy("user_id").agg(F.max(F.abs("value")).alias("s"))
    scaled = [F.struct(F.lit(p).alias("part"), F.lit(f"{p}_newer").alias("newer"), F.round(costmodel.scale_runtime(F.col("s"), costmodel.PEAKS[p], costmodel.PEAKS[f"{p}_newer"]), 6).alias("seconds")) for p in ("gpu", "fpga")]
    return longest.select("user_id", F.inline(F.array(*scaled)))


@query("peak_total", "SELECT l_suppkey AS node, CAST(sum(CAST(l_extendedprice AS DECIMAL(15,2))) AS DOUBLE) AS gflops, floor(CAST(sum(CAST(l_extendedprice AS DECIMAL(15,2))) AS DOUBLE) / 10) * 10 AS published FROM lineitem GROUP BY 1")
def peak_total(spark, d):
    """Suppliers as nodes and the prices of their line items as peaks of parts."""
    return costmodel.peak_totals(c.table(spark, d, "lineitem"), F.col("l_suppkey"), F.col("l_extendedprice").cast("decimal(15,2)"))


def _handed_sql(limits: tuple[str, ...], notes: dict[str, int]) -> str:
    """Candidates under each wave's threshold, and what became of the waves' batches."""
    known = " ".join(f"WHEN {w} THEN {x}" for w, x in enumerate(limits))
    rows = " ".join(f"UNION ALL SELECT 'queued_exchange', 'tail', '{stage}', CAST({n} AS BIGINT)" for stage, n in notes.items())
    return f"""WITH {o.staged('EV', _M, _RM, o.ranges(8, _M))}, m AS (SELECT 2 * min(distance) AS l, min(distance) FILTER (portion // 2 = 0) AS m0, min(distance) FILTER (portion // 2 = 1) AS m1 FROM lb),
h AS (SELECT *, CASE CAST(portion // 2 AS INTEGER) {known} END AS known FROM lb, m)
SELECT 'queued_exchange' AS method, 'tail' AS query_id, 'queued' AS stage, count(*) AS windows FROM h WHERE greatest(l1, l2, l3) <= known * (1 + 1e-9) + 1e-12 {rows}"""


def _handed(on_full: str):
    """Four waves of two portions, with a refining side that is busy at the second and the fourth.  In EV all waves have candidates."""
    def run(spark, d):
        b, q = one_block(spark, d, _M, c.events, 8)
        b = b.persist()
        least = search.portioned(b, q, band=_RM).matches.first().distance
        got = search.queued(b, q, band=_RM, refine="exchange", limits={"tail": 2 * least}, on_full=on_full, busy=lambda wave: wave % 2 == 1, wave_blocks=2)
        return metrics.queue_stats(got.stats).where("stage <> 'requeue_pruned'")

    return run


query("queue_stats_inline", _handed_sql(("l", "l", "least(l, m1)", "least(l, m0, m1)"), {"flushes": 2, "inline_batches": 2}))(_handed("inline"))
query("queue_stats_wait", _handed_sql(("l", "l", "least(l, m0)", "least(l, m0, m1)"), {"flushes": 4, "waits": 2}))(_handed("wait"))
query("queue_stats_spill", _handed_sql(("l", "l", "l", "least(l, m0)"), {"flushes": 3, "spilled_batches": 2}))(_handed("spill"))


@query("queue_stats")
def queue_stats(spark, d):
    b, q = counting(spark, d, 8)
    return metrics.queue_stats(search.queued(b, q, band=_RM, capacity=240).stats)


# what has the latest time waits for a later watermark
_STREAMED = o.distances("USER", N, keep_all=True, query=_EV_HEAD).replace("FROM events),", "FROM events WHERE ts < (SELECT max(ts) FROM events)),", 1)


@query("stream_best_match", f"WITH {_STREAMED}, k AS (SELECT *, row_number() OVER (PARTITION BY series_id ORDER BY distance, start) AS k FROM d) SELECT series_id, 'head' AS query_id, coalesce(start, 0) AS start, round(distance, 6) AS distance, total AS points, CAST(0 AS BIGINT) AS late FROM sizes LEFT JOIN (SELECT * FROM k WHERE k = 1) USING (series_id)")
def stream_best_match(spark, d):
    q = c.piece(c.events(spark, d), 1, N)
    stream = best_match.best_match_stream(best_match.event_stream(spark, d), kernels.prepare("head", q))
    got = best_match.run_to_end(stream, f"stream_best_{uuid.uuid4().hex}")
    return got.withColumn("distance", F.when(F.col("distance") < float("inf"), F.round("distance", 6)))


@query("stream_static_join", "WITH a AS (SELECT event_type, avg(value) AS mean FROM events GROUP BY 1) SELECT event_type AS series_id, count(*) AS n FROM events JOIN a USING (event_type) WHERE value > mean GROUP BY 1")
def stream_static_join(spark, d):
    """Points of a stream against a table: those over the mean of their series."""
    name = f"stream_join_{uuid.uuid4().hex}"
    means = c.table(spark, d, "events").groupBy(F.col("event_type").alias("series_id")).agg(F.avg("value").alias("mean"))
    over = best_match.event_stream(spark, d, "event_type").join(means, "series_id").where("x > mean").groupBy("series_id").agg(F.count("*").alias("n"))
    over.writeStream.format("memory").queryName(name).outputMode("complete").trigger(availableNow=True).start().awaitTermination()
    return spark.table(name)


# ---- experiment workloads: the answers of all their searches ---------------------------------------


def _workload_sql(name: str) -> str:
    every = workloads.cells(name, workloads.SMALL)
    parts = []
    for series, n in dict.fromkeys((x.series, x.n) for x in every):
        own = ", ".join(f"('{x.method}', '{x.option}')" for x in every if (x.series, x.n) == (series, n))
        for profile, options in workloads.PROFILES.items():
            fixed = {**options, "band": kernels.half_width(n, n, options["band"])} if options else {}
            best = o.best(series, n, **fixed)
            parts.append(f"SELECT '{name}' AS workload, '{series}' AS series, method, CAST({n} AS INTEGER) AS n, option, '{profile}' AS profile, (WITH {o.base(series, n)} SELECT count(*) FROM w) AS windows, start, distance FROM ({best}), (VALUES {own}) v(method, option)")
    return " UNION ALL ".join(parts)


for _w in workloads.NAMES:
    query(f"{_w.lower()}_answers", _workload_sql(_w))(lambda spark, d, w=_w: workloads.answers(spark, d, w))


def _many_sql() -> str:
    parts = []
    for series, key in (("TYPE", "event_type"), ("USER", "user_id")):
        for profile, options in workloads.PROFILES.items():
            fixed = {**options, "band": kernels.half_width(N, N, options["band"])} if options else {}
            best = o.best(series, N, "head", keep_all=True, query=_EV_HEAD, **fixed)
            parts.append(f"SELECT '{key}' AS series, '{profile}' AS profile, (WITH {o.base(series, N, keep_all=True, query=_EV_HEAD)} SELECT count(*) FROM w) AS windows, start, distance FROM ({best})")
    return " UNION ALL ".join(parts)


@query("w10_answers", _many_sql())
def w10_answers(spark, d):
    rows = [(r["series"], r["profile"], r["windows"], r["start"], round(r["distance"], 6)) for r in workloads.many_series(spark, d, N)]
    return spark.createDataFrame(rows, "series string, profile string, windows long, start long, distance double")


@query("w11_answers", ORACLES["local_best"])
def w11_answers(spark, d):
    return rounded(workloads.local_matches(spark, d, N))


@query("stream_dedup", "SELECT count(*) AS n FROM (SELECT DISTINCT event_id FROM events)")
def stream_dedup(spark, d):
    name = f"stream_dedup_{uuid.uuid4().hex}"
    raw = best_match.event_stream(spark, d).withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", "1 hour")
    twice = raw.unionByName(raw)  # replayed points
    once = twice.dropDuplicatesWithinWatermark(["tie"])
    counts = best_match.count_batches(once, name)
    return spark.createDataFrame([(sum(counts.values()),)], "n long")


# ---- around the search ---------------------------------------------------------------------------


def _series(name: str, make, sql: str) -> None:
    query(name, f"SELECT series_id, pos, round(x, 6) AS x FROM ({sql})")(lambda spark, d: make(spark, d).select("series_id", "pos", F.round("x", 6).alias("x")))


_series("series_events", c.events, o.SERIES["EV"])
_series("series_walk", c.walk, o.SERIES["WALK"])
_series("series_smooth", c.smooth, o.SERIES["SMOOTH"])
_series("series_daily_revenue", c.revenue, o.SERIES["REV"])
_series("series_json_field", c.json_field, o.SERIES["JSONK"])
_ORD_FILLED = "SELECT 'ORD' AS series_id, row_number() OVER (ORDER BY day) AS pos, x FROM (SELECT g.day, last_value(x IGNORE NULLS) OVER (ORDER BY g.day) AS x FROM (SELECT unnest(generate_series((SELECT min(CAST(o_orderdate AS DATE)) FROM orders), (SELECT max(CAST(o_orderdate AS DATE)) FROM orders), INTERVAL 1 DAY))::DATE AS day) g LEFT JOIN (SELECT CAST(o_orderdate AS DATE) AS day, CAST(sum(CAST(o_totalprice AS DECIMAL(15,2))) AS DOUBLE) AS x FROM orders GROUP BY 1) o ON g.day = o.day)"
_series("series_orders_filled", lambda spark, d: c.orders(spark, d, "forward_fill"), _ORD_FILLED)
_series("series_orders_zero", lambda spark, d: c.orders(spark, d, "zero"), _ORD_FILLED.replace("last_value(x IGNORE NULLS) OVER (ORDER BY g.day)", "coalesce(x, 0.0)"))


@query("match_points", f"WITH {o.distances('EV', N)}, b AS (SELECT start FROM d ORDER BY distance, series_id, start LIMIT 1) SELECT pos - start + 1 AS j, pos, x FROM t, b WHERE pos BETWEEN start AND start + {N - 1}")
def match_points(spark, d):
    blocks, q = tail_task(spark, d)
    return results.points_of(search.portioned(blocks, q).matches, c.events(spark, d)).select("j", "pos", "x")


def _timed_events(spark, d) -> DataFrame:
    e = c.table(spark, d, "events")
    pos = src.with_position(e, src.SeriesSpec(["ts", "event_id"], F.col("event_id"), [], "EV"))
    return pos.select("series_id", "pos", F.col("x").cast("long").alias("event_id")).join(e.select("event_id", F.col("ts").cast("timestamp_ntz").alias("ts")), "event_id").select("series_id", "pos", "ts")


@query("match_asof_order", f"WITH {_NEAR.removeprefix('WITH ')}, e AS (SELECT row_number() OVER (ORDER BY ts, event_id) AS pos, ts FROM events), h AS (SELECT start, ts FROM d, m, e WHERE distance <= least * 1.3 AND e.pos = start), o2 AS (SELECT o_orderdate, max(o_orderkey) AS k FROM orders GROUP BY 1) SELECT start, k AS o_orderkey FROM h ASOF LEFT JOIN o2 ON h.ts >= o2.o_orderdate")
def match_asof_order(spark, d):
    found = results.attach_time(within_eps(spark, d), _timed_events(spark, d)).select("start", F.col("from_ts").alias("at"))
    orders = c.table(spark, d, "orders").select(F.col("o_orderdate").cast("timestamp_ntz").alias("at"), "o_orderkey")
    return results.as_of(found, orders, "at", ["o_orderkey"]).select("start", "o_orderkey")


@query("match_overlap", f"WITH {o.distances('EV', N)}, m AS (SELECT min(distance) AS least FROM d), a AS (SELECT start FROM d, m WHERE distance <= least * 1.3) SELECT a.start AS start_a, b.start AS start_b FROM a JOIN a b ON abs(a.start - b.start) < {N}")
def match_overlap(spark, d):
    m = within_eps(spark, d)
    return results.overlapping(m, m, 64).select("start_a", "start_b")


@query("series_without_match", f"WITH {o.distances('USER', N, keep_all=True, query=_EV_HEAD)}, hit AS (SELECT DISTINCT series_id FROM d WHERE distance <= 400) SELECT DISTINCT series_id FROM s WHERE series_id NOT IN (SELECT series_id FROM hit)")
def series_without_match(spark, d):
    points = c.events(spark, d, "user_id")
    hits = search.within(c.block_frame(points, N), [("head", c.piece(c.events(spark, d), 1, N))], 400.0)
    return points.select("series_id").distinct().join(hits, "series_id", "left_anti")


def _stats_rows(spark, d) -> DataFrame:
    return private_run(spark, d).stats.where(F.col("stage").isin(*metrics.ENDS)).select(F.col("portion"), "stage", "windows").where("windows > 0")


_STATS = f"{_PRIVATE}, st AS (SELECT portion, stage, count(*) AS windows FROM x GROUP BY ALL)"
query("stats_cube", f"{_STATS} SELECT portion, stage, CAST(sum(windows) AS BIGINT) AS windows FROM st GROUP BY CUBE (portion, stage)")(lambda spark, d: _stats_rows(spark, d).cube("portion", "stage").agg(F.sum("windows").alias("windows")))
query("stats_rollup", f"{_STATS} SELECT portion, stage, CAST(sum(windows) AS BIGINT) AS windows FROM st GROUP BY ROLLUP (portion, stage)")(lambda spark, d: _stats_rows(spark, d).rollup("portion", "stage").agg(F.sum("windows").alias("windows")))
query("stats_pivot", f"{_STATS} SELECT portion, " + ", ".join(f"CAST(sum(windows) FILTER (stage = '{s}') AS BIGINT) AS {s}" for s in ("endpoints", "envelope", "swapped", "exact")) + " FROM st GROUP BY portion")(lambda spark, d: _stats_rows(spark, d).groupBy("portion").pivot("stage", ["endpoints", "envelope", "swapped", "exact"]).agg(F.sum("windows")))


def _stamped(spark, d) -> DataFrame:
    return c.table(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))


@query("events_tumbling", "SELECT time_bucket(INTERVAL 1 DAY, ts) AS start, count(*) AS n, round(CAST(sum(CAST(value AS DECIMAL(15,2))) AS DOUBLE), 6) AS total FROM events GROUP BY 1")
def events_tumbling(spark, d):
    w = _stamped(spark, d).groupBy(F.window("ts", "1 day")).agg(F.count("*").alias("n"), F.sum(F.col("value").cast("decimal(15,2)")).cast("double").alias("total"))
    return w.select(F.col("window.start").cast("timestamp_ntz").alias("start"), "n", "total")


@query("events_sliding", "SELECT time_bucket(INTERVAL 6 HOUR, ts) - to_hours(6 * k) AS start, count(*) AS n FROM events, range(4) g(k) GROUP BY 1")
def events_sliding(spark, d):
    w = _stamped(spark, d).groupBy(F.window("ts", "1 day", "6 hours")).agg(F.count("*").alias("n"))
    return w.select(F.col("window.start").cast("timestamp_ntz").alias("start"), "n")


@query("events_sessions", "WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 8 HOUR THEN 0 ELSE 1 END AS fresh FROM events), s AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT user_id, min(ts) AS start, count(*) AS n FROM s GROUP BY user_id, k")
def events_sessions(spark, d):
    w = _stamped(spark, d).groupBy("user_id", F.session_window("ts", "8 hours")).agg(F.count("*").alias("n"))
    return w.select("user_id", F.col("session_window.start").cast("timestamp_ntz").alias("start"), "n")


@query("stats_ranks", f"WITH {o.distances('EV', N)} SELECT start, rank() OVER (ORDER BY round(distance, 6)) AS r, ntile(10) OVER (ORDER BY round(distance, 6), start) AS tenth FROM d")
def stats_ranks(spark, d):
    blocks, q = tail_task(spark, d)
    every = search.within(blocks, q, 1e18).select("start", F.round("distance", 6).alias("v"), "query_id")
    w = Window.partitionBy("query_id")
    return every.select("start", F.rank().over(w.orderBy("v")).cast("long").alias("r"), F.ntile(10).over(w.orderBy("v", "start")).cast("long").alias("tenth"))
