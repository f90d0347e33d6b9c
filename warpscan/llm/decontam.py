"""Operator 6: benchmark decontamination by latent semantic retrieval.

1. Words of the benchmark form the vocabulary.  One map over all texts counts, for each of its words, the
   blocks of ``stride`` words that hold it, and the number of blocks: the inverse frequencies.
2. Benchmark passages (windows of ``window`` words) are rows of a TF-IDF matrix.  A randomised SVD, run
   as passes over the distributed rows, gives the latent space.  What is
   orthogonal to every benchmark passage adds nothing to a cosine with one, so the space
   of these rows is all that retrieval needs.  Its rank is the smallest that keeps most of every
   passage: unrelated passages have a flat spectrum, and a fixed low rank would lose some of them.
3. One more map over all texts slides the window over each text.  By linearity a window's product with a passage
   in the latent space is the sum of its words' products, which are a table made once; so every window meets every
   passage, and none is filtered out before.  An item that fills little of a window has
   a lower threshold: what a near copy of it can reach there.  Items shorter than a window are also looked for as
   exact sequences of words, at every word of a text.
4. Candidates are verified on words around the window: the longest common subsequence with the item, and
   whether the item's answer (its own column, or its last words) occurs in order.  A near copy needs
   the subsequence alone; a paraphrase needs a shorter one, a high cosine and the answer.  Of an item much longer
   than a window, a near copy of one passage is enough.  A count of common words, which no subsequence exceeds,
   spares most candidates the program.

Items are loaded in groups of bounded number, and indexed in blocks whose tables have a bounded size; as many blocks
as fit the bound of what is broadcast share one scan of the corpus.  A block with a passage that does
not keep its share within the rank, or whose table is too large, is halved until none is; one item alone that can't be is an error.

Edges: an item id with several texts stands for all of them; null and empty texts and items match nothing; long texts are read whole; repeated rows give the same
hits; an item with fewer than ``least_words`` words must have all its words there in order; an empty
table on either side gives no hits.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import learn
from . import textkernel as tk
from .scratch import Shield, share

U64 = np.uint64


@dataclass(frozen=True)
class Params:
    window: int = 32
    stride: int = 16
    rank: int = 1024  # most dimensions of the latent space
    keep: float = 0.9  # share of its squared length that every passage must keep in the space
    extra: int = 12  # columns of the random range finder beyond the rank
    powers: int = 1
    cosine: float = 0.35
    slack: float = 0.8  # of a near copy's cosine, for uneven weights
    copy: float = 0.75  # share of an item's words in order that makes a near copy
    paraphrase: float = 0.5
    paraphrase_cosine: float = 0.55
    answer_words: int = 5
    passage_copy: float = 0.9  # share of a passage's words in order, for items of more than two windows
    least_words: int = 6
    items_per_block: int = 500
    items_per_load: int = 5000  # whose words are on the driver at a time
    block_bytes: int = 64 << 20  # of one block's table
    scan_bytes: int = 128 << 20  # of all tables that one scan uses
    seed: int = 3


def words(arr: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of runs of letters and digits in lower case, and where each text's begin."""
    cp, offs = tk.code_points(arr)
    inside = tk.word_table()[cp] if len(cp) else np.zeros(0, bool)
    starts, ends, at = tk.runs(inside, offs)
    if not len(starts):
        return np.zeros(0, U64), at
    return tk.run_hashes(tk.lower_table()[cp], starts, ends, tk.symbol_table(0x110000)), at


class Vocabulary:
    """Numbers of known words by hash; unknown words have the number after the last."""

    def __init__(self, known: np.ndarray):
        self.known = np.unique(known)
        self.bits = max(8, int(len(self.known)).bit_length() + 4)
        self.levels, left = [], np.arange(len(self.known))
        while len(left):
            slot = self._slot(self.known[left], len(self.levels))
            table = np.full(1 << self.bits, -1, np.int32)
            table[slot[::-1]] = left[::-1]
            self.levels.append(table)
            left = left[table[slot] != left]

    def _slot(self, h: np.ndarray, level: int) -> np.ndarray:
        return ((tk.mix64(h + U64(level)) if level else h) >> U64(64 - self.bits)).astype(np.int64)

    def __len__(self) -> int:
        return len(self.known)

    def find(self, h: np.ndarray) -> np.ndarray:
        out = np.full(len(h), len(self), np.int32)
        todo = np.arange(len(h))
        for level, table in enumerate(self.levels):
            got = table[self._slot(h[todo], level)]
            hit = got >= 0
            hit[hit] = self.known[got[hit]] == h[todo[hit]]
            out[todo[hit]] = got[hit]
            todo = todo[(got >= 0) & ~hit]
            if not len(todo):
                break
        return out


def window_starts(n: int, p: Params) -> list[int]:
    """A window starts at every stride, so each is one or two whole blocks of stride words; the last may be short."""
    return [*range(0, max(1, n - p.stride), p.stride)]


def _count_blocks(batches, vocab, stride: int):
    seen, blocks = np.zeros(len(vocab.value), np.int64), 0
    for batch in batches:
        for part in tk.slices(batch, "text"):
            h, at = words(part.column("text"))
            if not len(h):
                continue
            owner = tk.segment_ids(at)
            block = (np.arange(len(h)) - at[owner]) // stride
            per = -(-np.diff(at) // stride)
            first = np.concatenate([[0], np.cumsum(per)])
            blocks += int(first[-1])
            num = vocab.value.find(h)
            known = num < len(vocab.value)
            pair = (first[owner] + block)[known] * (len(vocab.value) + 1) + num[known]
            # one block's words lie together, so sorting the slice's pairs is sorting within blocks
            pair.sort()
            pair = pair[np.concatenate([[True], pair[1:] != pair[:-1]])] if len(pair) else pair
            seen += np.bincount(pair % (len(vocab.value) + 1), minlength=len(seen))
    at = np.flatnonzero(seen)
    yield pa.RecordBatch.from_arrays([pa.array(np.append(at, -1)), pa.array(np.append(seen[at], blocks))], names=["word", "n"])


def _passages(batches, vocab, idf, p: Params):
    """TF-IDF rows of length 1 of items' windows."""
    for batch in batches:
        h, at = words(batch.column("text"))
        for i, (a, b) in enumerate(zip(at[:-1], at[1:], strict=True)):
            if b == a:
                continue
            num = vocab.find(h[a:b])
            for s in window_starts(b - a, p):
                n, tf = np.unique(num[s : s + p.window], return_counts=True)
                row = tf * idf[n]
                yield batch.column("item_id")[i].as_py(), s, n, row / np.sqrt((row * row).sum())


def _row_batches(batches, vocab, idf, p: Params):
    for batch in batches:
        rows = list(_passages([batch], vocab.value, idf.value, p))
        if rows:
            yield pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], pa.int64()), pa.array([r[1] for r in rows], pa.int32()), pa.array([r[2].astype(np.int32).tobytes() for r in rows], pa.binary()), pa.array([r[3].tobytes() for r in rows], pa.binary())], names=["item_id", "start", "words", "weights"])


#: Bytes of one chunk of a sum, and tasks that make sums: a task that adds chunks up holds no more than both multiplied.
_CHUNK_BYTES, _GRAM_TASKS = 1 << 20, 8


def _gram_part(batches, basis):
    """Sum over a task's rows of row' (row basis), in chunks of words; chunks without words of these rows are left out."""
    total, met = np.zeros_like(basis.value), np.zeros(len(basis.value), bool)
    for batch in batches:
        for w, x in zip(batch.column("words"), batch.column("weights"), strict=True):
            at, x = np.frombuffer(w.as_buffer(), np.int32), np.frombuffer(x.as_buffer(), np.float64)
            total[at] += np.outer(x, x @ basis.value[at])
            met[at] = True
    step = max(1, _CHUNK_BYTES // max(1, 8 * total.shape[1]))
    for i in range(0, len(total), step):
        if met[i : i + step].any():
            yield pa.RecordBatch.from_arrays([pa.array([i], pa.int64()), pa.array([total[i : i + step].tobytes()], pa.binary())], names=["chunk", "part"])


def _add_parts(table):
    total = sum(np.frombuffer(x.as_buffer(), np.float64) for x in table.column("part"))
    return pa.table({"chunk": table.column("chunk")[:1], "part": pa.array([total.tobytes()], pa.binary())})


def randomised_svd(rows: DataFrame, size: int, count: int, p: Params) -> np.ndarray:
    """Orthonormal right singular vectors (size x rank) of the distributed rows, largest first.

    Each pass multiplies a narrow basis by the Gram matrix, with sums made per task and then per chunk of
    words; what comes to the driver has the size of the basis, bounded by the vocabulary of a block of items.
    """
    context = rows.sparkSession.sparkContext
    width = min(size, count, p.rank) + min(p.extra, size - min(size, count, p.rank))

    def times_gram(basis: np.ndarray) -> np.ndarray:
        shared = context.broadcast(basis)  # vocabulary and rank of one block
        parts = rows.select("words", "weights").mapInArrow(lambda it: _gram_part(it, shared), "chunk long, part binary")
        got = parts.groupBy("chunk").applyInArrow(_add_parts, "chunk long, part binary").toArrow()
        shared.destroy()
        out = np.zeros((size, width))
        for at, x in zip(got.column("chunk").to_pylist(), got.column("part"), strict=True):
            part = np.frombuffer(x.as_buffer(), np.float64).reshape(-1, width)
            out[at : at + len(part)] = part
        return out

    basis = np.random.default_rng(p.seed).normal(size=(size, width))
    for _ in range(1 + p.powers):
        basis = np.linalg.qr(times_gram(basis))[0]
    inner = basis.T @ times_gram(basis)
    value, turn = np.linalg.eigh((inner + inner.T) / 2)
    best = np.argsort(-value)[: p.rank]
    return basis @ turn[:, best[value[best] > 1e-9]]


def lcs(item: list, other: list) -> int:
    """Length of the longest common subsequence, by bit-parallel rows."""
    where: dict = {}
    for i, w in enumerate(item):
        where[w] = where.get(w, 0) | 1 << i
    full = row = (1 << len(item)) - 1
    for w in other:
        if m := where.get(w):
            u = row & m
            row = ((row + u) | (row - u)) & full
    return len(item) - row.bit_count()


@dataclass
class Index:
    vocab: Vocabulary
    weight2: np.ndarray  # squared weight of each word, unknown words last
    near: np.ndarray  # product of each word with each passage in the latent space, unknown words (zero) last
    passages: np.ndarray  # latent vectors of the passages
    item_of: np.ndarray  # number of each passage's item
    start_of: np.ndarray  # first word of each passage
    ids: list  # of the items, as they are reported
    words_of: list  # hashes of each item's words
    answer_of: list
    bag_at: np.ndarray  # where each item's different words begin in bag and times
    bag: np.ndarray
    times: np.ndarray
    least: np.ndarray  # threshold of each passage
    exact: Sequences

    @property
    def bytes(self) -> int:
        return self.near.nbytes + self.passages.nbytes


def threshold(n: int, p: Params) -> float:
    """The cosine at which windows are candidates for an item of n words."""
    return min(p.cosine, p.slack * p.copy * min(1.0, n / p.window) ** 0.5)


class Sequences:
    """Finds items shorter than a window as runs of the same words."""

    def __init__(self, words_of: list, vocab: Vocabulary, below: int):
        self.items: dict = {}  # length -> hash of the sequence -> numbers of items
        self.first, self.last = np.zeros((2, below, len(vocab) + 1), bool)
        for item, own in enumerate(words_of):
            if len(own) < below:
                ends = vocab.find(own[[0, -1]])
                self.first[len(own), ends[0]] = self.last[len(own), ends[1]] = True
                key = int(self._hash(own, np.zeros(1, np.int64), len(own))[0])
                self.items.setdefault(len(own), {}).setdefault(key, []).append(item)
        self.any = self.first.any(0)

    @staticmethod
    def _hash(h: np.ndarray, at: np.ndarray, n: int) -> np.ndarray:
        out = np.zeros(len(at), U64)
        for j in range(n):
            out = tk.mix64(out + h[at + j])
        return out

    def find(self, h: np.ndarray, num: np.ndarray, left: np.ndarray):
        """(place, item, length) of every occurrence; left is how many words a text still has at each word."""
        start = np.flatnonzero(self.any[num])
        for n, known in self.items.items():
            at = start[self.first[n][num[start]] & (left[start] >= n)]
            at = at[self.last[n][num[at + n - 1]]]
            key = self._hash(h, at, n)
            for i in np.flatnonzero(np.isin(key, np.fromiter(known, U64, len(known)))).tolist():
                for item in known[int(key[i])]:
                    yield int(at[i]), item, n


def _candidates(num: np.ndarray, at: np.ndarray, x: Index, p: Params, piece: int = 256):
    """(text, passage, first word, end, cosine) of the windows that are near a passage, as arrays."""
    n = np.diff(at)
    per = -(-n // p.stride)
    base = np.concatenate([[0], np.cumsum(per)])  # a text's first block
    doc = np.repeat(np.arange(len(n)), per)
    a = at[doc] + (np.arange(len(doc)) - base[doc]) * p.stride  # a window is known by its first block
    mid, b = np.minimum(a + p.stride, at[doc + 1]), np.minimum(a + p.window, at[doc + 1])
    all_w = np.concatenate([[0], np.cumsum(x.weight2[num])])
    scale = (1 / np.sqrt(np.maximum(all_w[b] - all_w[a], 1e-9))).astype(np.float32)
    scale[(np.arange(len(doc)) != base[doc]) & (mid == b)] = 0  # the last block alone is a window only in short texts
    tok = np.flatnonzero(num < len(x.vocab))
    known = num[tok]
    lo, hi = np.searchsorted(tok, a), np.searchsorted(tok, mid)
    found = []
    for c in range(0, len(doc), piece):
        own = np.arange(c, min(c + piece + 1, len(doc)))  # one more, as a window's second block
        have = hi[own] - lo[own]
        order = np.argsort(-have, kind="stable")
        first, left = lo[own][order], len(own) - np.cumsum(np.bincount(have))
        total = np.zeros((len(own), x.near.shape[1]), np.float32)
        for j, m in enumerate(left[:-1]):  # m blocks have more than j known words
            total[:m] += np.take(x.near, known[first[:m] + j], axis=0)
        back = np.empty(len(own), np.int64)
        back[order] = np.arange(len(own))
        cos = total[back[:piece]]
        two = np.flatnonzero(mid[own[:piece]] < b[own[:piece]])
        cos[two] += total[back[two + 1]]
        own = own[:piece]
        cos *= scale[own, None]
        hit = np.flatnonzero(cos >= x.least)
        r, k = hit // cos.shape[1], hit % cos.shape[1]
        found.append((doc[own[r]], k, a[own[r]], b[own[r]], cos.ravel()[hit]))
    return [np.concatenate(f) for f in zip(*found, strict=True)] if found else [np.zeros(0, np.int64)] * 5


def _find_hits(batches, indexes: list, p: Params):
    for batch in batches:
        for part in tk.slices(batch, "text"):
            h, at = words(part.column("text"))
            if not len(h):
                continue
            ids, owner = part.column("doc_id").to_pylist(), tk.segment_ids(at)
            for index in indexes:
                x = index.value
                num = x.vocab.find(h)
                doc, k, a, b, cos = _candidates(num, at, x, p)
                item = x.item_of[k]
                from_, length = x.start_of[k], np.minimum(p.window, np.array([len(x.words_of[i]) for i in item.tolist()], np.int64) - x.start_of[k])
                met, more = set(), []
                for i, one, m in x.exact.find(h, num, at[owner + 1] - np.arange(len(h))):
                    if (owner[i], one) not in met:  # one place is enough
                        met.add((owner[i], one))
                        more.append((owner[i], one, i, i + m, 1.0, 0, m))
                both = [np.concatenate([c, np.array(d, c.dtype)]) for c, d in zip((doc, item, a, b, cos, from_, length), zip(*more, strict=True) if more else [()] * 7, strict=True)]
                yield from _verified(both, h, num, at, ids, x, p)


def _may_hold(num: np.ndarray, item: np.ndarray, lo: np.ndarray, hi: np.ndarray, need: np.ndarray, x: Index, most: int = 1 << 20) -> np.ndarray:
    """Pairs whose stretch lo to hi of the text holds at least ``need`` of the item's words, each as often as it is in both.

    An item's bag has its rarest words first: those that lack most in other texts, so a first look at the first half refutes most pairs.
    """
    place = np.flatnonzero(num < len(x.vocab))
    wide = len(num) + 1
    key = num[place].astype(np.int64) * wide + place
    key.sort()
    rows = np.arange(len(item))
    spare = np.bincount(np.repeat(np.arange(len(x.ids)), np.diff(x.bag_at)), x.times, len(x.ids))[item] - need + 1e-9  # words that may lack
    middle = (x.bag_at[:-1] + x.bag_at[1:] + 1) // 2
    for begin, end in ((x.bag_at[:-1], middle), (middle, x.bag_at[1:])):
        many = (end - begin)[item[rows]]
        cut = np.searchsorted(np.cumsum(many), np.arange(most, int(many.sum()) + most, most))
        for s, e in zip(np.append(0, cut[:-1] + 1), np.append(cut[:-1] + 1, len(rows)), strict=True):
            pair = np.repeat(np.arange(s, e), many[s:e])
            at = np.arange(len(pair)) - np.repeat(np.cumsum(many[s:e]) - many[s:e], many[s:e]) + begin[item[rows[pair]]]
            from_ = x.bag[at] * wide
            n = np.searchsorted(key, from_ + hi[rows[pair]]) - np.searchsorted(key, from_ + lo[rows[pair]])
            spare[rows[s:e]] -= np.bincount(pair - s, x.times[at] - np.minimum(n, x.times[at]), minlength=e - s)
        rows = rows[spare[rows] >= 0]
    return rows


def _verified(found, h, num, at, ids, x: Index, p: Params):
    d, item, a, b, cos, from_, length = found
    size = np.array([len(w) for w in x.words_of], np.int64)[item]
    lo, hi = np.maximum(at[d], a - size), np.minimum(at[d + 1], b + size)
    near_cos = p.paraphrase_cosine * np.sqrt(np.minimum(1, size / p.window))  # what a window shows of a short item
    need = np.where(size < p.least_words, size, np.where(cos >= near_cos, p.paraphrase, p.copy) * size)
    need = np.where(size > 2 * p.window, np.minimum(need, p.passage_copy * length), need)
    rows = _may_hold(num, item, lo, hi, need, x)
    best: dict = {}
    for r in rows.tolist():
        own, near = x.words_of[item[r]], h[lo[r] : hi[r]].tolist()
        share = lcs(own, near) / len(own)
        answer = x.answer_of[item[r]]
        told = bool(answer) and lcs(answer, near) == len(answer)
        ok = share == 1 if len(own) < p.least_words else share >= p.copy or share >= p.paraphrase and cos[r] >= near_cos[r] and told
        if not ok and len(own) > 2 * p.window:
            ok = lcs(own[from_[r] : from_[r] + length[r]], near) >= p.passage_copy * length[r]
        key = (int(d[r]), x.ids[item[r]])
        if ok and (share, float(cos[r])) > best.get(key, (0, 0))[:2]:
            best[key] = (share, float(cos[r]), told, int(a[r] - at[d[r]]))
    if best:
        keys, rows = list(best), list(best.values())
        yield pa.RecordBatch.from_arrays([pa.array([ids[d] for d, _ in keys], pa.int64()), pa.array([i for _, i in keys], pa.int64()), *(pa.array([r[j] for r in rows], t) for j, t in enumerate((pa.float64(), pa.float64(), pa.bool_(), pa.int64())))], names=["doc_id", "item_id", "lcs", "cosine", "answer", "at_word"])


def _item_words(batches):
    for batch in batches:
        h, at = words(batch.column("text"))
        g, to = words(batch.column("answer"))
        packed = [[v[a:b].tobytes() for a, b in zip(o[:-1], o[1:], strict=True)] for v, o in ((h, at), (g, to))]
        yield pa.RecordBatch.from_arrays([batch.column("item_id"), batch.column("name"), *(pa.array(x, pa.binary()) for x in packed)], names=["item_id", "name", "words", "answer"])


def build_indexes(docs: DataFrame, items: DataFrame, p: Params):
    """The indexes of one load of items, with each item in one of them; none if the items have no words."""
    context = docs.sparkSession.sparkContext
    if "name" not in items.columns:
        items = items.withColumn("name", F.col("item_id"))
    raw = items.mapInArrow(_item_words, "item_id long, name long, words binary, answer binary").toArrow().to_pylist()
    names = {r["item_id"]: r["name"] for r in raw}
    words_of = {r["item_id"]: np.frombuffer(r["words"], U64) for r in raw if r["words"]}
    if not words_of:
        return
    vocab = Vocabulary(np.concatenate(list(words_of.values())))
    shared = context.broadcast(vocab)
    counts = docs.select("text").mapInArrow(lambda it: _count_blocks(it, shared, p.stride), "word long, n long").groupBy("word").agg(F.sum("n").alias("n"))
    found = counts.toArrow()
    shared.destroy()
    word, n = found.column("word").to_numpy(), found.column("n").to_numpy()
    blocks = int(n[word < 0].sum())
    df = np.zeros(len(vocab))
    df[word[word >= 0]] = n[word >= 0]
    answers = {r["item_id"]: np.frombuffer(r["answer"], U64).tolist() for r in raw}
    every = list(words_of)
    todo = [every[i : i + p.items_per_block] for i in range(0, len(every), p.items_per_block)][::-1]
    while todo:
        ids = todo.pop()
        few = {k: words_of[k] for k in ids}
        index, passages = None, sum(len(window_starts(len(v), p)) for v in few.values())
        known = Vocabulary(np.concatenate(list(few.values())))
        # far more passages than dimensions are not worth the passes
        if len(ids) == 1 or passages <= 2 * p.rank and 4 * passages * len(known) <= p.block_bytes:
            own = items if len(ids) == len(words_of) else items.where(F.col("item_id").isin(ids))
            index = _index(own, few, names, answers, known, np.log((1 + blocks) / (1 + df[vocab.find(known.known)])) + 1, p)
        if index is not None:
            yield index
        elif len(ids) > 1:
            todo += [ids[len(ids) // 2 :], ids[: len(ids) // 2]]
        else:
            raise ValueError(f"benchmark item {ids[0]} has a passage that keeps less than {p.keep} of its squared length in {p.rank} dimensions; raise Params.rank")


def _index(items: DataFrame, words_of: dict, names: dict, answers: dict, vocab: Vocabulary, idf: np.ndarray, p: Params) -> Index | None:
    """The index of items; None if a passage keeps less than p.keep within the rank."""
    context = items.sparkSession.sparkContext
    shared, weights = context.broadcast(vocab), context.broadcast(idf)
    rows = items.select("item_id", "text").coalesce(_GRAM_TASKS).mapInArrow(lambda it: _row_batches(it, shared, weights, p), "item_id long, start int, words binary, weights binary").persist()
    got = rows.toArrow().to_pylist()
    space = randomised_svd(rows, len(vocab), len(got), p)
    rows.unpersist()
    shared.destroy()
    weights.destroy()
    passages = np.stack([np.frombuffer(r["weights"], np.float64) @ space[np.frombuffer(r["words"], np.int32)] for r in got])
    kept = np.cumsum(passages**2, 1).min(0)
    if kept[-1] < p.keep:
        return None
    rank = 1 + int(np.searchsorted(kept, p.keep))
    space, passages = space[:, :rank], passages[:, :rank]
    near = np.concatenate([idf[:, None] * (space @ passages.T), np.zeros((1, len(passages)))]).astype(np.float32)
    number = {k: i for i, k in enumerate(words_of)}
    lists = [v.tolist() for v in words_of.values()]
    bags = [np.unique(vocab.find(v), return_counts=True) for v in words_of.values()]
    rare = [np.argsort(-idf[w], kind="stable") for w, _ in bags]
    bags = [(w[o], n[o]) for (w, n), o in zip(bags, rare, strict=True)]
    item_of = np.array([number[r["item_id"]] for r in got])
    least = np.array([threshold(len(lists[i]), p) for i in item_of.tolist()], np.float32)
    told = [answers[k] or v[-p.answer_words :] for k, v in zip(words_of, lists, strict=True)]
    return Index(
        vocab, np.append(idf, np.median(idf)) ** 2, near, passages.astype(np.float32), item_of, np.array([r["start"] for r in got], np.int64), [names[k] for k in words_of], lists, told,
        np.concatenate([[0], np.cumsum([len(w) for w, _ in bags])]), np.concatenate([w for w, _ in bags]).astype(np.int64), np.concatenate([n for _, n in bags]), least, Sequences(list(words_of.values()), vocab, p.window),
    )


def hits(docs: DataFrame, benchmark: DataFrame, p: Params = Params()) -> DataFrame:
    """doc_id, item_id, lcs, cosine, answer, at_word: the contaminated pairs, one row each."""
    answer = F.col("answer").cast("string") if "answer" in benchmark.columns else F.lit(None).cast("string")
    items = benchmark.select(F.col("item_id").cast("long").alias("item_id"), F.col("text").cast("string").alias("text"), answer.alias("answer")).where("item_id is not null").distinct()
    # an id may have several texts: each is an item, known by a hash of the row until it is reported
    items = items.select(F.xxhash64("item_id", "text", "answer").alias("item_id"), F.col("item_id").alias("name"), "text", "answer")
    loads = max(1, -(-items.count() // p.items_per_load))
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    schema = "doc_id long, item_id long, lcs double, cosine double, answer boolean, at_word long"
    out = docs.sparkSession.createDataFrame([], schema)

    def scan(shared: list) -> DataFrame:
        return out.unionByName(texts.mapInArrow(lambda it: _find_hits(it, shared, p), schema))

    for i in range(loads):
        own = items.where(F.pmod(F.xxhash64("item_id"), F.lit(loads)) == i)
        shared, size = [], 0
        for index in build_indexes(docs, own, p):
            if shared and size + index.bytes > p.scan_bytes:
                out, shared, size = scan(shared), [], 0
            size += index.bytes
            shared.append(share(docs.sparkSession, index))
            del index
            learn.release()
        if shared:
            out = scan(shared)
    return out


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, p: Params = Params()) -> DataFrame:
    """The documents that no benchmark item was found in, with the columns they came with.

    A contaminated id goes with all its rows.
    """
    found = hits(docs, benchmark, p).select(F.col("doc_id").alias("_hit")).distinct()
    shield = Shield(docs, "doc_id", "text")
    return shield.restore(shield.inside.join(found, F.col("doc_id").cast("long") == F.col("_hit"), "left_anti"))
