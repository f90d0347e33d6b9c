"""Operator 9: approximate nearest neighbours by robust-pruned directed graphs, one for each shard.

Equal vectors collapse to one node that carries their k + 1 smallest ids, which is all that a
result can hold of them.  Nodes are dealt to shards of bounded size by a hash of the vector, so shards are even
whatever the data hold.  In a shard, points are inserted in batches: a greedy
beam search proposes neighbours, relaxed distance pruning keeps those that no kept neighbour is much closer to,
and backward edges are pruned in the same way.  The finished graphs are a table.

Queries come in blocks; each block meets each shard's graph (a block of the stated query set against
all rows) and a beam search returns its nearest nodes, whose cosines are computed in double
precision from the original vectors.  A window keeps the k nearest of all shards.

Edges: vectors that are null, empty, zero, or hold null or non-finite components take no part;
vectors of different lengths never meet; ties go to the smaller id; a query that has no other
vector gives no row; repeated rows count once; an empty table gives no rows.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .scratch import Scratch


@dataclass(frozen=True)
class Params:
    k: int = 5
    shard_rows: int = 32768  # a search computes distances to a few hundredths of them
    shard_bytes: int = 32 << 20  # of a shard's vectors; long ones make smaller shards
    degree: int = 32
    build_beam: int = 64
    beam: int = 112
    relax: float = 1.2
    batch: int = 256
    query_block: int = 512
    seed: int = 5


def _unit(v: np.ndarray) -> np.ndarray:
    v = v / np.maximum(np.abs(v).max(1, keepdims=True), 1e-300)
    return (v / np.sqrt((v * v).sum(1, keepdims=True))).astype(np.float32)


def beam_search(points: np.ndarray, edges: np.ndarray, start: int, asked: np.ndarray, beam: int, width: int = 2) -> tuple[np.ndarray, np.ndarray, int]:
    """The ``beam`` nearest nodes met from start, nearest first, for all asked points in step: ids (-1: none) and
    distances; and how many distances were computed.  A step opens the ``width`` nearest unopened nodes of each beam.
    """
    n = len(asked)
    ids, far = np.full((n, beam), -1, np.int64), np.full((n, beam), np.inf, np.float32)
    ids[:, 0], far[:, 0] = start, ((asked - points[start]) ** 2).sum(1)
    open_ = np.zeros((n, beam), bool)
    open_[:, 0] = True
    seen = np.zeros((n, len(points)), bool)
    seen[:, start] = True
    rows, count = np.arange(n), n
    while len(rows):
        # lists are sorted, so the first open nodes are the nearest
        now = open_[rows] & (np.cumsum(open_[rows], 1) <= width)
        who, at = np.nonzero(now)
        open_[rows[who], at] = False
        near = edges[ids[rows[who], at]]
        who = np.repeat(rows[who], near.shape[1])
        near = near.ravel()
        fresh = near >= 0
        fresh[fresh] = ~seen[who[fresh], near[fresh]]
        who, near = who[fresh], near[fresh]
        key = np.unique(who * len(points) + near)  # two nodes opened in one step may share a neighbour
        who, near = key // len(points), key % len(points)
        seen[who, near] = True
        count += len(who)
        gap = 2 - 2 * np.einsum("id,id->i", points[near], asked[who])
        many = np.bincount(who, minlength=n)[rows]
        wide = int(many.max(initial=0))
        if wide:
            place = np.arange(len(who)) - np.repeat(np.cumsum(many) - many, many)
            line = np.repeat(np.arange(len(rows)), many)
            more_ids, more_far = np.full((len(rows), wide), -1, np.int64), np.full((len(rows), wide), np.inf, np.float32)
            more_ids[line, place], more_far[line, place] = near, gap
            all_ids, all_far = np.concatenate([ids[rows], more_ids], 1), np.concatenate([far[rows], more_far], 1)
            all_open = np.concatenate([open_[rows], np.isfinite(more_far)], 1)
            best = np.argsort(all_far, 1, kind="stable")[:, :beam]
            pick = np.arange(len(rows))[:, None]
            ids[rows], far[rows], open_[rows] = all_ids[pick, best], all_far[pick, best], all_open[pick, best]
        rows = rows[open_[rows].any(1)]
    ids[~np.isfinite(far)] = -1
    return ids, far, count


def prune(points: np.ndarray, owners: np.ndarray, found: np.ndarray, degree: int, relax: float) -> np.ndarray:
    """Of found neighbours (-1: none) of each owner, at most degree: nearest first, skipping those that a kept one covers."""
    found = np.where(found == owners[:, None], -1, found)
    order = np.argsort(found, 1, kind="stable")
    found = np.take_along_axis(found, order, 1)
    twice = np.zeros(found.shape, bool)
    twice[:, 1:] = found[:, 1:] == found[:, :-1]
    own = points[found]
    gap = 2 - 2 * np.einsum("bcd,bd->bc", own, points[owners])
    gap[(found < 0) | twice] = np.inf
    between = 2 - 2 * np.matmul(own, own.transpose(0, 2, 1))
    kept = np.full((len(owners), degree), -1, np.int64)
    rows = np.arange(len(owners))
    for j in range(degree):
        at = np.argmin(gap, 1)
        ok = np.isfinite(gap[rows, at])
        if not ok.any():
            break
        kept[ok, j] = found[rows[ok], at[ok]]
        covered = relax * relax * between[rows, at] <= gap
        covered[rows, at] = True
        gap[covered & ok[:, None]] = np.inf
    return kept


def build(points: np.ndarray, p: Params) -> tuple[np.ndarray, int]:
    """Edges (nodes x degree, -1: none) and the node where searches start.

    While the graph grows, a node may have half as many edges again as degree, so that it is pruned once for many backward edges.
    """
    n, room = len(points), p.degree + p.degree // 2
    rng = np.random.default_rng(p.seed)
    start = int(np.argmax(points @ points.mean(0)))
    edges = np.full((n, room), -1, np.int64)  # a row's edges come before its free places
    if n > 1:
        some = min(p.degree // 2, n - 1)
        edges[:, :some] = rng.integers(0, n, (n, some))
        edges[edges == np.arange(n)[:, None]] = -1
        edges = -np.sort(-edges, 1)

    def pruned(nodes: np.ndarray, found: np.ndarray) -> None:
        for a in range(0, len(nodes), p.batch):
            part = nodes[a : a + p.batch]
            edges[part, : p.degree] = prune(points, part, found[a : a + p.batch], p.degree, p.relax)
            edges[part, p.degree :] = -1

    order = rng.permutation(n)
    for a in range(0, n, p.batch):
        now = order[a : a + p.batch]
        met = beam_search(points, edges, start, points[now], p.build_beam)[0]
        pruned(now, np.concatenate([met, edges[now]], 1))
        back = np.stack([edges[now, : p.degree].ravel(), np.repeat(now, p.degree)])
        back = back[:, back[0] >= 0]
        back = back[:, np.argsort(back[0], kind="stable")]
        nodes, first, many = np.unique(back[0], return_index=True, return_counts=True)
        row = np.repeat(np.arange(len(nodes)), many)
        place = np.arange(len(row)) - first[row]
        used = (edges[nodes] >= 0).sum(1)
        full = used + many > room
        ok = ~full[row]
        edges[nodes[row[ok]], (used[row] + place)[ok]] = back[1, ok]
        wide = np.full((len(nodes), many.max(initial=0)), -1, np.int64)
        wide[row, place] = back[1]
        pruned(nodes[full], np.concatenate([edges[nodes[full]], wide[full]], 1))
    over = np.flatnonzero(edges[:, p.degree] >= 0) if n else np.zeros(0, np.int64)
    pruned(over, edges[over])
    return edges[:, : p.degree], start


def usable(vectors: DataFrame, key: str = "vec_id", value: str = "embedding") -> DataFrame:
    """id, v (doubles), dim of the vectors that take part."""
    v = F.col(value).cast("array<double>")
    good = F.coalesce((F.size("v") > 0) & ~F.exists("v", lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf"))) & F.exists("v", lambda x: x != 0), F.lit(False))
    return vectors.select(F.col(key).cast("long").alias("id"), v.alias("v")).where(F.col("id").isNotNull() & F.col("v").isNotNull()).where(good)


def _flat(col) -> np.ndarray:
    """A column of lists of equal length as a matrix."""
    col = col.combine_chunks() if isinstance(col, pa.ChunkedArray) else col
    return col.flatten().to_numpy(zero_copy_only=False).reshape(len(col), -1)


def _build_shard(p: Params):
    def run(table):
        table = table.take(pa.compute.sort_indices(table, sort_keys=[("first", "ascending")]))
        v = _flat(table.column("v"))
        edges, start = build(_unit(v), p)
        ids = _flat(table.column("ids"))
        return pa.table({"shard": table.column("shard")[:1], "nodes": [len(v)], "start": [start], "v": [v.tobytes()], "edges": [edges.astype(np.int32).tobytes()], "ids": [ids.tobytes()]}).cast(pa.schema([("shard", pa.string()), ("nodes", pa.int64()), ("start", pa.int64()), ("v", pa.binary()), ("edges", pa.binary()), ("ids", pa.binary())]))

    return run


def _pack_block(table):
    table = table.take(pa.compute.sort_indices(table, sort_keys=[("id", "ascending")]))
    return pa.table({"block": table.column("block")[:1], "dim": table.column("dim")[:1], "asked": [table.column("id").to_numpy().tobytes()], "q": [_flat(table.column("v")).tobytes()]})


def _search(batches, p: Params):
    for batch in batches:
        for i in range(batch.num_rows):
            row = {c: batch.column(c)[i].as_py() for c in batch.schema.names}
            n = row["nodes"]
            v = np.frombuffer(row["v"], np.float64).reshape(n, -1)
            edges = np.frombuffer(row["edges"], np.int32).reshape(n, -1).astype(np.int64)
            ids = np.frombuffer(row["ids"], np.int64).reshape(n, -1)
            asked, q = np.frombuffer(row["asked"], np.int64), np.frombuffer(row["q"], np.float64).reshape(-1, v.shape[1])
            met = beam_search(_unit(v), edges, row["start"], _unit(q), p.beam)[0][:, : p.k + 1]
            at, col = np.nonzero(met >= 0)
            node = met[at, col]
            scale = lambda m: m / np.abs(m).max(1, keepdims=True)  # noqa: E731  keeps squares finite
            a, b = (q, v) if _safe(q) and _safe(v) else (scale(q), scale(v))
            score = (a[at] * b[node]).sum(1) / (np.sqrt((a * a).sum(1))[at] * np.sqrt((b * b).sum(1))[node])
            who, what, value = np.repeat(asked[at], ids.shape[1]), ids[node].ravel(), np.repeat(score, ids.shape[1])
            ok = (what != np.iinfo(np.int64).min) & (what != who)
            yield pa.RecordBatch.from_arrays([pa.array(who[ok]), pa.array(what[ok]), pa.array(value[ok])], names=["query_id", "vec_id", "score"])


def _safe(m: np.ndarray) -> bool:
    size = np.abs(m)
    return bool(size.max() < 1e100 and size[size > 0].min() > 1e-100)


def search(vectors: DataFrame, asks, p: Params = Params(), key: str = "vec_id", value: str = "embedding") -> DataFrame:
    """query_id, rank, vec_id, score; ``asks`` is a condition on the column id that picks the queries."""
    spark = vectors.sparkSession
    scratch = Scratch(spark, "ann")
    good = scratch.keep("good", usable(vectors, key, value))
    # ids of equal vectors: the smallest k + 1 of each of many parts first, then of all
    few = good.distinct().withColumn("part", F.pmod("id", F.lit(256)))
    for by in (["v", "part"], ["v"]):
        few = few.withColumn("_n", F.row_number().over(Window.partitionBy(*by).orderBy("id"))).where(F.col("_n") <= p.k + 1).drop("_n")
    none = F.lit(int(np.iinfo(np.int64).min)).cast("long")
    padded = F.slice(F.concat(F.array_sort(F.collect_list("id")), F.array_repeat(none, p.k + 1)), 1, p.k + 1)
    nodes = scratch.keep("nodes", few.groupBy("v").agg(F.min("id").alias("first"), padded.alias("ids")))
    count, longest = nodes.agg(F.count("*"), F.max(F.size("v"))).first()
    shards = max(1, -(-count // max(1, min(p.shard_rows, p.shard_bytes // (8 * (longest or 1))))))
    shard = F.concat_ws("-", F.size("v"), F.pmod(F.xxhash64("v"), F.lit(shards)))
    built = nodes.withColumn("shard", shard).groupBy("shard").applyInArrow(_build_shard(p), "shard string, nodes long, start long, v binary, edges binary, ids binary")
    graphs = scratch.keep("graphs", built)
    asked = good.where(asks).distinct().withColumn("dim", F.size("v"))
    blocks = max(1, -(-asked.count() // p.query_block))
    asked = asked.withColumn("block", F.concat_ws("-", "dim", F.pmod(F.xxhash64("id"), F.lit(blocks))))
    packed = asked.groupBy("block").applyInArrow(_pack_block, "block string, dim int, asked binary, q binary")
    dealt = packed.select("asked", "q", F.explode(F.transform(F.sequence(F.lit(0), F.lit(shards - 1)), lambda i: F.concat_ws("-", "dim", i))).alias("shard"))
    found = dealt.join(graphs, "shard").select("nodes", "start", "v", "edges", "ids", "asked", "q").mapInArrow(lambda it: _search(it, p), "query_id long, vec_id long, score double")
    order = Window.partitionBy("query_id").orderBy(F.col("score").desc(), "vec_id")
    return found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= p.k).select("query_id", "rank", "vec_id", "score")
