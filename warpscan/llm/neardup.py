"""Operator 3: near-duplicate groups by SetSketch registers.

1. One map over the texts gives each its set size, a 128-bit hash of its shingle set, and its
   registers.  Texts with equal sets collapse to the smallest id, so later work counts
   different sets only.
2. Bands of registers are bucket keys.  Each bucket links its smallest member with each
   other one: as many pairs as members.  The likelihood estimate drops pairs that are several
   standard errors below the threshold, the rest are confirmed on full sets, and
   components follow from confirmed links.
3. A bucket whose members are all in one component needs nothing more, which settles large
   groups of copies.  In the others, members outside the most frequent component are compared with all of
   other components by registers, in groups of bounded size, each pair in the first band that it
   shares.  Rows with a candidate get their full sets, and each group confirms all of its candidate
   pairs by itself; only links that join two components leave it, so what moves grows with the
   members and not with the pairs.  No link that the bands find is lost, and no bucket is capped.

Bands are as long as the threshold allows for a share of at most 1e-6 of pairs at the threshold to meet in
none: 25 bands of 5 registers at 0.85 (4e-7), 32 of 4 at 0.8 (5e-8).  The estimate passes over a link at the threshold with
probability 3e-6 (4.5 standard errors); ``slack=float("inf")`` confirms all pairs that meet.

Edges: null and empty texts have size 0 and link with nothing; a text with fewer words than a
shingle is one shingle; repeated rows and repeated ids with equal texts fall into one group; a null id has a null
component; very long texts are read whole; an empty table gives no rows.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import setsketch as ss
from . import textkernel as tk
from .components import components
from .scratch import Scratch, Shield

U64 = np.uint64


@dataclass(frozen=True)
class Params:
    words: int = 5
    percent: int = 80  # least similarity of a link, in hundredths
    slack: float = 4.5  # standard errors by which an estimate may miss the threshold
    block: int = 256  # members that meet in one group

    @property
    def floor(self) -> float:
        t = self.percent / 100
        return t - self.slack * (t * (1 - t) / ss.M) ** 0.5 if t < 1 else 1 - 1e-9

    @property
    def rows(self) -> int:
        """Registers of a band."""
        return ss.band_rows(self.percent / 100)


def shingle_sets(arr: pa.Array, words: int) -> tuple[np.ndarray, np.ndarray]:
    """The sorted distinct shingle hashes of each text, and where each text's begin."""
    w, at = tk.ascii_words(arr)
    n = np.diff(at)
    if not len(w):
        return w, np.zeros(len(arr) + 1, np.int64)
    h = np.zeros(len(w), U64)
    for k in range(words):
        h[: len(w) - k] = tk.mix64(h[: len(w) - k] * U64(0xD6E8FEB86659FD93) + w[k:])
    owner = tk.segment_ids(at)
    place = np.arange(len(w)) - at[owner]
    keep = place + words <= n[owner]
    for d in np.flatnonzero((n > 0) & (n < words)):  # a short text is one shingle
        whole = np.zeros(1, U64)
        for x in w[at[d] : at[d + 1]]:
            whole = tk.mix64(whole * U64(0xD6E8FEB86659FD93) + x)
        keep[at[d]], h[at[d]] = True, tk.mix64(whole + U64(n[d]))[0]
    h, owner = h[keep], owner[keep]
    order = np.lexsort((h, owner))
    h, owner = h[order], owner[order]
    new = np.ones(len(h), bool)
    new[1:] = (h[1:] != h[:-1]) | (owner[1:] != owner[:-1])
    h, owner = h[new], owner[new]
    return h, np.searchsorted(owner, np.arange(len(arr) + 1))


def _sketch(batches, words: int):
    for batch in batches:
        for part in tk.slices(batch, "text"):
            h, at = shingle_sets(part.column("text"), words)
            one = np.concatenate([np.zeros(1, U64), np.cumsum(tk.mix64(h))])
            two = np.concatenate([np.zeros(1, U64), np.cumsum(tk.mix64(h ^ U64(0xABCDEF)))])
            regs = ss.registers(h, at)
            yield pa.RecordBatch.from_arrays(
                [part.column("doc_id"), pa.array(np.diff(at)), pa.array((one[at[1:]] - one[at[:-1]]).view(np.int64)), pa.array((two[at[1:]] - two[at[:-1]]).view(np.int64)), _rows_as_binary(regs)],
                names=["doc_id", "n", "h1", "h2", "regs"],
            )


def _rows_as_binary(a: np.ndarray) -> pa.Array:
    width = a.shape[1] * a.itemsize
    return pa.BinaryArray.from_buffers(pa.binary(), len(a), [None, pa.py_buffer(np.arange(len(a) + 1, dtype=np.int32) * width), pa.py_buffer(np.ascontiguousarray(a).tobytes())])


def _regs(col: pa.Array) -> np.ndarray:
    data, _ = tk.utf8(col)
    return np.frombuffer(data.tobytes(), np.uint16).reshape(-1, ss.M)


def _sets(batches, words: int):
    for batch in batches:
        for part in tk.slices(batch, "text"):
            h, at = shingle_sets(part.column("text"), words)
            packed = pa.BinaryArray.from_buffers(pa.binary(), len(at) - 1, [None, pa.py_buffer((at * 8).astype(np.int32)), pa.py_buffer(h.tobytes())])
            yield pa.RecordBatch.from_arrays([part.column("doc_id"), packed], names=["id", "grams"])


def _likely(batches, floor: float, percent: int):
    for batch in batches:
        na, nb = (batch.column(c).to_numpy(zero_copy_only=False) for c in ("na", "nb"))
        ok = (np.minimum(na, nb) * 100 >= np.maximum(na, nb) * percent) & (na > 0) & (nb > 0)
        if ok.any():
            at = np.flatnonzero(ok)
            got = ss.estimate(_regs(batch.column("ra"))[at], _regs(batch.column("rb"))[at], na[at], nb[at])
            ok[at] = got >= floor
        yield batch.select(["a", "b"]).filter(pa.array(ok))


def _confirm(batches, percent: int):
    for batch in batches:
        ok = np.zeros(batch.num_rows, bool)
        for i, (x, y) in enumerate(zip(batch.column("ga"), batch.column("gb"), strict=True)):
            x, y = np.frombuffer(x.as_buffer(), U64), np.frombuffer(y.as_buffer(), U64)
            both = np.concatenate([x, y])
            both.sort(kind="stable")
            common = int((both[1:] == both[:-1]).sum())
            ok[i] = 100 * common >= percent * (len(x) + len(y) - common)
        yield batch.select(["a", "b"]).filter(pa.array(ok))


_ROW = ["bucket", "g", "h", "band", "id", "comp", "resid", "role", "n", "regs"]
_ROW_TYPE = "bucket long, g int, h int, band int, id long, comp long, resid boolean, role int, n long, regs binary"


def _whole_groups(batches):
    """Tables that hold whole groups (bucket, g, h) only, and where each group starts, from rows sorted by group."""
    held = None
    for batch in _then_none(batches):
        if batch is not None:
            table = pa.Table.from_batches([batch])
            table = pa.concat_tables([held, table]) if held is not None else table
        elif held is None:
            return
        else:
            table = held
        key = [table.column(c).to_numpy() for c in ("bucket", "g", "h")]
        new = np.ones(len(table), bool)
        new[1:] = (key[0][1:] != key[0][:-1]) | (key[1][1:] != key[1][:-1]) | (key[2][1:] != key[2][:-1])
        starts = np.flatnonzero(new)
        end = len(table) if batch is None else int(starts[-1])  # the last group may go on in the next batch
        held = None if batch is None else table.slice(end)
        if end:
            yield pa.concat_batches(table.slice(0, end).to_batches()), np.append(starts[starts < end], end)


def _candidates(rows: pa.RecordBatch, starts: np.ndarray, p: Params, most_pairs: int = 1 << 15):
    """Pairs (x, y) of rows that lie in different components and may be linked, in pieces.

    In a group each row of role 0 meets each of role 1.  A pair is looked at only in the first band that it
    shares, so it comes up once in all buckets.
    """
    ids, comp, n, band = (rows.column(c).to_numpy() for c in ("id", "comp", "n", "band"))
    resid, role = (rows.column(c).to_numpy(zero_copy_only=False) for c in ("resid", "role"))
    regs = _regs(rows.column("regs"))
    group = np.repeat(np.arange(len(starts) - 1), np.diff(starts))
    hosts = np.flatnonzero(role == 1)
    lo, hi = np.searchsorted(group[hosts], group), np.searchsorted(group[hosts], group, side="right")
    seekers = np.flatnonzero(role == 0)
    meets = (hi - lo)[seekers]
    cut = np.searchsorted(np.cumsum(meets), np.arange(most_pairs, int(meets.sum()) + most_pairs, most_pairs))
    for a, b in zip(np.append(0, cut[:-1] + 1), np.append(cut[:-1] + 1, len(seekers)), strict=True):
        x = np.repeat(seekers[a:b], meets[a:b])
        if not len(x):
            continue
        y = hosts[np.arange(len(x)) - np.repeat(np.cumsum(meets[a:b]) - meets[a:b], meets[a:b]) + lo[x]]
        ok = (comp[x] != comp[y]) & (~resid[y] | (ids[x] < ids[y])) & (np.minimum(n[x], n[y]) * 100 >= np.maximum(n[x], n[y]) * p.percent)
        x, y = x[ok], y[ok]
        rx, ry = regs[x], regs[y]
        same = (rx == ry).sum(1)
        ok = same >= (p.floor - 0.05) * ss.M  # equal registers are at least as frequent as equal elements
        x, y, rx, ry, same = x[ok], y[ok], rx[ok], ry[ok], same[ok]
        ok = ss.first_common_band(rx, ry, p.rows) == band[x]
        x, y, rx, ry, same = x[ok], y[ok], rx[ok], ry[ok], same[ok]
        if not len(x):
            continue
        more = (rx > ry).sum(1)
        ok = ss.likeliest_jaccard(more, ss.M - same - more, same, n[x], n[y]) >= p.floor
        yield x[ok], y[ok]


def _seeking(batches, p: Params):
    """The rows that are part of at least one candidate pair of their group."""
    for rows, starts in _whole_groups(batches):
        needed = np.zeros(rows.num_rows, bool)
        for x, y in _candidates(rows, starts, p):
            needed[x] = needed[y] = True
        yield rows.filter(pa.array(needed))


def overlaps(sets: list[np.ndarray], x: np.ndarray, y: np.ndarray, width: int = 4096) -> np.ndarray:
    """Sizes of the intersections of different sets (sorted, distinct) number x[i] and y[i].

    Few pairs are merged one by one.  For many, the elements that several sets share are columns of 0 and 1, and
    products of matrices count all pairs at once, ``width`` columns at a time.
    """
    if len(x) <= 2 * len(sets):
        out = np.zeros(len(x), np.int64)
        for i, (a, b) in enumerate(zip(x, y, strict=True)):
            both = np.concatenate([sets[a], sets[b]])
            both.sort(kind="stable")
            out[i] = (both[1:] == both[:-1]).sum()
        return out
    owner = np.repeat(np.arange(len(sets)), [len(s) for s in sets])
    every = np.concatenate(sets)
    order = np.argsort(every, kind="stable")
    every, owner = every[order], owner[order]
    column = np.cumsum(np.append(0, every[1:] != every[:-1])) if len(every) else np.zeros(0, np.int64)
    often = np.bincount(column) > 1 if len(column) else np.zeros(0, bool)
    keep = often[column]
    column, owner = (np.cumsum(often) - 1)[column[keep]], owner[keep]
    common = np.zeros((len(sets), len(sets)), np.float32)  # exact up to 2**24 shared elements
    for c in range(0, int(often.sum()), width):
        a, b = np.searchsorted(column, [c, c + width])
        part = np.zeros((len(sets), width), np.float32)
        part[owner[a:b], column[a:b] - c] = 1
        common += part @ part.T
    return common[x, y].astype(np.int64)


def _settle(batches, p: Params):
    """Links between components inside each group, confirmed on full sets: those that join what isn't joined yet.

    Every candidate pair is confirmed or refuted; of the links, a spanning forest of the group's components goes out, so
    there are fewer of them than members.
    """
    for rows, starts in _whole_groups(batches):
        pairs = [np.concatenate(c) for c in zip(*_candidates(rows, starts, p), strict=True)]
        if not pairs:
            continue
        ids, comp, n = (rows.column(c).to_numpy() for c in ("id", "comp", "n"))
        grams, out = rows.column("grams"), []
        group = np.searchsorted(starts, pairs[0], side="right")
        order = np.argsort(group, kind="stable")
        for at in np.split(order, np.flatnonzero(np.diff(group[order])) + 1):
            used, local = np.unique(np.concatenate([pairs[0][at], pairs[1][at]]), return_inverse=True)
            x, y = local[: len(at)], local[len(at) :]
            both = overlaps([np.frombuffer(grams[int(i)].as_buffer(), U64) for i in used], x, y)
            ok = 100 * both >= p.percent * (n[used[x]] + n[used[y]] - both)
            root: dict[int, int] = {}

            def find(c: int) -> int:
                while (up := root.get(c, c)) != c:
                    root[c] = c = root.get(up, up)
                return c

            for i, j in zip(used[x[ok]], used[y[ok]], strict=True):
                a, b = find(int(comp[i])), find(int(comp[j]))
                if a != b:
                    root[max(a, b)] = min(a, b)
                    out.append((min(ids[i], ids[j]), max(ids[i], ids[j])))
        if out:
            yield pa.RecordBatch.from_arrays([pa.array([int(o[k]) for o in out], pa.int64()) for k in (0, 1)], names=["a", "b"])


def _then_none(batches):
    yield from (b for b in batches if b.num_rows)
    yield None


def _open_rows(members: DataFrame, comp: DataFrame, block: int) -> DataFrame:
    """Rows of the buckets that still hold several components, dealt to groups of bounded size.

    A bucket's most frequent component is its main one; only members outside it seek partners.  Seekers in chunks
    (h) meet all members in chunks (g): a member outside the main component goes to every g once as seeker.
    """
    placed = members.join(comp.select(F.col("node").alias("id"), "root"), "id", "left").select("bucket", "band", "id", F.coalesce("root", "id").alias("comp"))
    sizes = placed.groupBy("bucket", "comp").agg(F.count("*").alias("c"))
    open_ = sizes.groupBy("bucket").agg(F.count("*").alias("comps"), F.sum("c").alias("members"), F.max(F.struct("c", (-F.col("comp")).alias("neg"))).alias("main")).where("comps > 1")
    open_ = open_.select("bucket", F.ceil(F.col("members") / block).cast("int").alias("ng"), F.ceil((F.col("members") - F.col("main.c")) / block).cast("int").alias("nh"), (-F.col("main.neg")).alias("main"))
    rows = placed.join(open_, "bucket").withColumn("resid", F.col("comp") != F.col("main"))
    g, h = F.pmod(F.xxhash64("id"), F.col("ng")).cast("int"), F.pmod(F.xxhash64("id", F.lit(1)), F.col("nh")).cast("int")
    host = F.transform(F.sequence(F.lit(0), F.col("nh") - 1), lambda i: F.struct(g.alias("g"), i.alias("h"), F.lit(1).alias("role")))
    seek = F.transform(F.sequence(F.lit(0), F.col("ng") - 1), lambda i: F.struct(i.alias("g"), h.alias("h"), F.lit(0).alias("role")))
    dealt = rows.select("bucket", "band", "id", "comp", "resid", F.explode(F.when(F.col("resid"), F.concat(seek, host)).otherwise(host)).alias("e"))
    return dealt.select("bucket", "e.g", "e.h", "band", "id", "comp", "resid", "e.role")


def groups(docs: DataFrame, p: Params = Params()) -> DataFrame:
    """doc_id, n_shingles, component_id, kept for every document."""
    spark = docs.sparkSession
    scratch = Scratch(spark, "neardup")
    words, percent, floor = p.words, p.percent, p.floor
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    sketch = scratch.keep("sketch", texts.mapInArrow(lambda it: _sketch(it, words), "doc_id long, n long, h1 long, h2 long, regs binary"))
    same = ["h1", "h2", "n"]
    reps = sketch.where("n > 0 and doc_id is not null").groupBy(*same).agg(F.min("doc_id").alias("id"), F.first("regs").alias("regs"))
    reps = scratch.keep("reps", reps)

    width = 2 * p.rows
    keys = [F.xxhash64(F.lit(i), F.substring("regs", 1 + i * width, width)) for i in range(ss.M // p.rows)]
    banded = reps.select("id", F.posexplode(F.array(*keys)).alias("band", "bucket"))
    buckets = banded.groupBy("bucket").agg(F.min("id").alias("hub"), F.count("*").alias("members")).where("members > 1")
    members = scratch.keep("members", banded.join(buckets, "bucket"))

    def likely(pairs: DataFrame) -> DataFrame:
        side = reps.select("id", "n", "regs")
        both = pairs.join(side.toDF("a", "na", "ra"), "a").join(side.toDF("b", "nb", "rb"), "b")
        return both.mapInArrow(lambda it: _likely(it, floor, percent), "a long, b long")

    stars = members.where("id <> hub").select(F.col("hub").alias("a"), F.col("id").alias("b")).distinct()
    pairs = scratch.keep("pairs0", likely(stars))
    wanted = members.select("id").distinct()
    grams = texts.join(wanted, texts.doc_id == wanted.id, "left_semi").mapInArrow(lambda it: _sets(it, words), "id long, grams binary")
    grams = scratch.keep("grams", grams)

    def confirmed(pairs: DataFrame) -> DataFrame:
        both = pairs.join(grams.toDF("b", "gb"), "b").join(grams.toDF("a", "ga"), "a")
        return both.mapInArrow(lambda it: _confirm(it, percent), "a long, b long")

    links = scratch.keep("links0", confirmed(pairs))
    comp = scratch.keep("comp0", components(links, scratch, "cc0"))
    scratch.drop("pairs0")
    dealt = _open_rows(members, comp, p.block).join(reps.select("id", "n", "regs"), "id").select(*_ROW)
    rows = scratch.keep("open", _by_group(dealt).mapInArrow(lambda it: _seeking(it, p), _ROW_TYPE))
    more = scratch.keep("links1", _by_group(rows.join(grams, "id")).mapInArrow(lambda it: _settle(it, p), "a long, b long"))
    scratch.drop("open", "grams", "members")
    joined = comp.select(F.col("node").alias("a"), F.col("root").alias("b")).unionByName(more)
    comp = scratch.keep("comp1", components(joined, scratch, "cc1"))
    scratch.drop("links0", "links1", "comp0")
    mine = reps.select(*same, "id").join(comp.select(F.col("node").alias("id"), "root"), "id", "left").select(*same, F.coalesce("root", "id").alias("root"))
    # empty texts link with nothing, and so need no join: all of them would have one key
    out = sketch.where("n > 0").select("doc_id", *same).join(mine, same, "left")
    out = out.select("doc_id", "n", "root").unionByName(sketch.where("n = 0").select("doc_id", "n", F.lit(None).cast("long").alias("root")))
    final = F.coalesce("root", "doc_id")
    return out.select("doc_id", F.col("n").alias("n_shingles"), F.when(F.col("doc_id").isNotNull(), final).alias("component_id"), (F.col("doc_id") == final).alias("kept"))


def _by_group(rows: DataFrame) -> DataFrame:
    return rows.repartition("bucket", "g", "h").sortWithinPartitions("bucket", "g", "h", "role")


def drop_copies(docs: DataFrame, p: Params = Params()) -> DataFrame:
    """The documents without those that are near copies of one with a smaller id; columns as they came.

    Of rows with the same id, the first in the order of text and then of the other columns (by hash) stays.  Rows without an id are
    in no group, and stay.
    """
    found = groups(docs, p).where("kept").select(F.col("doc_id").alias("_kept_id")).distinct()
    shield = Shield(docs, "doc_id", "text")
    kept = shield.inside.join(found, F.col("doc_id").cast("long") == F.col("_kept_id"), "left_semi")
    if docs.groupBy("doc_id").count().where("count > 1 and doc_id is not null").limit(1).count():
        order = [F.col("text"), F.xxhash64(*[c for c in shield.inside.columns if not shield.inside.schema[c].dataType.typeName().startswith("map")])]
        kept = kept.withColumn("_n", F.row_number().over(Window.partitionBy("doc_id").orderBy(*order))).where("_n = 1").drop("_n")
    return shield.restore(kept.unionByName(shield.inside.where("doc_id is null")))
