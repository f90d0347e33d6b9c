"""SQL for DuckDB that states each registered query as an exhaustive computation."""

from __future__ import annotations

INF = "'infinity'::DOUBLE"

SERIES = {
    "EV": "SELECT 'EV' AS series_id, row_number() OVER (ORDER BY ts, event_id) AS pos, value AS x FROM events",
    "TYPE": "SELECT event_type AS series_id, row_number() OVER (PARTITION BY event_type ORDER BY ts, event_id) AS pos, value AS x FROM events",
    "USER": "SELECT CAST(user_id AS VARCHAR) AS series_id, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS pos, value AS x FROM events",
    "WALK": "SELECT 'WALK' AS series_id, row_number() OVER (ORDER BY ts, event_id) AS pos, CAST(sum(CAST(round(value * 100) AS BIGINT) - 5000) OVER (ORDER BY ts, event_id) AS DOUBLE) / 100.0 AS x FROM events",
    "SMOOTH": "SELECT 'SMOOTH' AS series_id, n - 7 AS pos, s / 800.0 AS x FROM (SELECT row_number() OVER o AS n, CAST(sum(CAST(round(value * 100) AS BIGINT)) OVER (ORDER BY ts, event_id ROWS BETWEEN 7 PRECEDING AND CURRENT ROW) AS DOUBLE) AS s FROM events WINDOW o AS (ORDER BY ts, event_id)) WHERE n >= 8",
    "REV": "SELECT 'REV' AS series_id, row_number() OVER (ORDER BY day) AS pos, x FROM (SELECT CAST(l_shipdate AS DATE) AS day, CAST(sum(CAST(l_extendedprice AS DECIMAL(15,2)) * (1 - CAST(l_discount AS DECIMAL(4,2)))) AS DOUBLE) AS x FROM lineitem GROUP BY 1)",
    "ORD": "SELECT 'ORD' AS series_id, row_number() OVER (ORDER BY day) AS pos, x FROM (SELECT CAST(o_orderdate AS DATE) AS day, CAST(sum(CAST(o_totalprice AS DECIMAL(15,2))) AS DOUBLE) AS x FROM orders GROUP BY 1)",
    "JSONK": "SELECT 'JSONK' AS series_id, row_number() OVER (ORDER BY ts, event_id) AS pos, CAST(json_extract_string(props, '$.k') AS DOUBLE) AS x FROM events WHERE json_extract_string(props, '$.k') IS NOT NULL",
}


def distance(w: str, q: str, n: int, m: int | None = None, cost: str = "abs", band: int | None = None) -> str:
    """Rows of the program over w, cells over q, each list grown by one reduction."""
    m = n if m is None else m
    d = f"({w}[i] - {q}[j])"
    free = f"abs({d})" if cost == "abs" else f"{d} * {d}"
    if band is not None:
        free = f"CASE WHEN abs(i - j) <= {max(band, abs(n - m))} THEN {free} ELSE {INF} END"
    matrix = f"list_transform(range(1, {n + 1}), lambda i: list_transform(range(1, {m + 1}), lambda j: {free}))"
    first = "[0.0::DOUBLE" + f", {INF}" * m + "]"
    cells = f"list_reduce([[{INF}]] || list_transform(range(1, {m + 1}), lambda j: [c[j], prev[j + 1], prev[j]]), lambda acc, t: acc || [t[1] + least(t[2], t[3], acc[-1])])"
    return f"list_reduce([{first}] || {matrix}, lambda prev, c: {cells})[{m + 1}]"


def znorm(x: str) -> str:
    return f"list_transform({x}, lambda v: CASE WHEN list_stddev_pop({x}) > 1e-12 THEN (v - list_avg({x})) / list_stddev_pop({x}) ELSE 0.0 END)"


def env(x: str, n: int, r: int, pick: str) -> str:
    return f"list_transform(range(1, {n + 1}), lambda i: list_{pick}({x}[greatest(1, i - {r}):i + {r}]))"


def gap(x: str, lower: str, upper: str, n: int, cost: str = "abs") -> str:
    g = f"greatest({lower}[i] - {x}[i], {x}[i] - {upper}[i], 0.0)"
    return f"list_transform(range(1, {n + 1}), lambda i: {g if cost == 'abs' else f'{g} * {g}'})"


def ends(w: str, q: str, n: int) -> str:
    return f"abs({w}[1] - {q}[1])" + (f" + abs({w}[{n}] - {q}[{n}])" if n > 1 else "")


def base(series: str, n: int, *, keep_all: bool = False, norm: str = "none", query: str | None = None) -> str:
    """s, t (target), q (query), w (windows).  The query is the tail unless another is given."""
    points = SERIES[series]
    where = "" if keep_all else f" WHERE pos <= total - {n}"
    query = query or f"SELECT list(x ORDER BY pos) AS q FROM s JOIN sizes USING (series_id) WHERE pos > total - {n}"
    w, q = (znorm("w"), znorm("q")) if norm == "z" else ("w", "q")
    return f"""s AS ({points}), sizes AS (SELECT series_id, max(pos) AS total FROM s GROUP BY 1),
t AS (SELECT s.* FROM s JOIN sizes USING (series_id){where}),
q0 AS ({query}), q AS (SELECT {q} AS q FROM q0),
w0 AS (SELECT series_id, pos AS start, list(x) OVER (PARTITION BY series_id ORDER BY pos ROWS BETWEEN CURRENT ROW AND {n - 1} FOLLOWING) AS w FROM t),
w AS (SELECT series_id, start, {w} AS w FROM w0 WHERE len(w) = {n})"""


def distances(series: str, n: int, *, cost="abs", band=None, norm="none", keep_all=False, query=None) -> str:
    return f"{base(series, n, keep_all=keep_all, norm=norm, query=query)},\nd AS (SELECT series_id, start, {distance('w', 'q', n, cost=cost, band=band)} AS distance FROM w, q)"


def best(series: str, n: int, name: str = "tail", *, by: str = "", limit: int = 1, where: str = "", **options) -> str:
    """The closest windows, rounded after the choice."""
    part = f"PARTITION BY {by}" if by else ""
    return f"""WITH {distances(series, n, **options)}
SELECT '{name}' AS query_id, series_id, start, CAST({n} AS INTEGER) AS length, round(distance, 6) AS distance FROM (
  SELECT *, row_number() OVER ({part} ORDER BY distance, series_id, start) AS k FROM d {where}) WHERE k <= {limit}"""


def ranges(parts: int, n: int) -> str:
    """Portions of the target as rows (portion, a, b)."""
    return f"""SELECT k AS portion, CASE WHEN k = 0 THEN 1 ELSE greatest(1, k * f - {n} + 2) END AS a, CASE WHEN k = {parts - 1} THEN total ELSE (k + 1) * f END AS b
  FROM range({parts}) g(k), (SELECT max(pos) AS total, max(pos) // {parts} AS f FROM t)"""


def sides(alpha: float, n: int) -> str:
    """The two sides of a split; b is the last point of the last window."""
    return f"""SELECT portion, CASE portion WHEN 0 THEN 1 ELSE cut + 1 END AS a, CASE portion WHEN 0 THEN cut + {n - 1} ELSE total END AS b
  FROM range(2) g(portion), (SELECT max(pos) AS total, CAST(floor({alpha} * greatest(0, max(pos) - {n} + 1)) AS BIGINT) AS cut FROM t)"""


OWN = f"coalesce(min(distance) OVER (PARTITION BY portion ORDER BY start ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), {INF})"


def in_rounds(size: int) -> tuple[str, str, str]:
    """Tables of the least distance of earlier rounds, the threshold that uses them, and the rows it is for."""
    more = f"""rmin AS (SELECT (start - a) // {size} AS rnd, min(distance) AS m FROM lb GROUP BY 1),
rlim AS (SELECT x.rnd, min(y.m) AS g FROM rmin x LEFT JOIN rmin y ON y.rnd < x.rnd GROUP BY x.rnd),
own AS (SELECT *, {OWN} AS o FROM lb),
"""
    return more, f"least(o, coalesce(g, {INF}))", f"(SELECT * FROM own JOIN rlim ON rlim.rnd = (start - a) // {size})"


def staged(series: str, n: int, r: int, parts: str = "SELECT 0 AS portion, 1 AS a, max(pos) AS b FROM t", bsf: tuple = ("", OWN, "lb"), own_points: bool = True, stages: tuple = ("endpoints", "envelope", "swapped")) -> str:
    """Where each window ends under thresholds that are running minima: x(portion, start, stage).

    A pruned window never holds a smaller distance than the threshold, so the threshold before a window is
    the least distance of all windows before it, pruned or not.
    """
    over = "bsf * (1 + 1e-9) + 1e-12"
    cases = " ".join(f"WHEN {lb} > {over} THEN '{name}'" for name, lb in (("endpoints", "l1"), ("envelope", "l2"), ("swapped", "l3")) if name in stages)
    points = "pr" if own_points else "(SELECT portion, 1 AS a, total AS b FROM pr, (SELECT max(pos) AS total FROM t))"
    return f"""{distances(series, n, band=r)},
pr AS ({parts}),
pts AS (SELECT portion, pos, min(x) OVER o AS lo, max(x) OVER o AS hi FROM t JOIN {points} z ON pos BETWEEN z.a AND z.b WINDOW o AS (PARTITION BY portion ORDER BY pos ROWS BETWEEN {r} PRECEDING AND {r} FOLLOWING)),
ed AS (SELECT portion, pos AS start, list(lo) OVER f AS lo, list(hi) OVER f AS hi FROM pts WINDOW f AS (PARTITION BY portion ORDER BY pos ROWS BETWEEN CURRENT ROW AND {n - 1} FOLLOWING)),
lb AS (SELECT pr.portion, pr.a, d.start, distance, {ends('w', 'q', n)} AS l1, list_sum({gap('w', env('q', n, r, 'min'), env('q', n, r, 'max'), n)}) AS l2,
  list_sum({gap('q', 'lo', 'hi', n)}) AS l3 FROM d JOIN pr ON d.start BETWEEN pr.a AND pr.b - {n - 1} JOIN w ON w.start = d.start JOIN ed ON ed.start = d.start AND ed.portion = pr.portion, q),
{bsf[0]}run AS (SELECT *, {bsf[1]} AS bsf FROM {bsf[2]}),
x AS (SELECT *, {f"CASE {cases} ELSE 'exact' END" if cases else "'exact'"} AS stage FROM run)"""
