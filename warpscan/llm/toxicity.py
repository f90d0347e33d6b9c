"""Operator 2: toxicity scores from a convolutional text classifier, with thresholds by language.

Words (runs of letters and digits, in lower case) are hashed to learned vectors, each the sum
of one for the word and one for its first letters, so rare words share their stem; filters of
several widths slide over the text, each filter's largest response is kept, and a logistic
layer turns the responses into a score.  Trained in numpy by adaptive gradient descent; only
the window with the largest response of each filter learns from a text.

At scoring, each word's product with each position of each filter is a row of a table, so a
window's response is a sum of table rows.  Windows are worked off in blocks of bounded size,
with running maxima for each text: texts of any length are read whole in bounded memory.

Edges: null and empty texts have no window and get the score of zero responses; repeated rows
are scored alike; an empty table gives no rows; a language with too few labelled rows uses
the common threshold; without labels of both classes the score is the smoothed share.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import learn
from . import textkernel as tk
from .scratch import share

#: Texts of either class that training may see.
SAMPLE_PER_CLASS = 2000


@dataclass(frozen=True)
class Params:
    bits: int = 20
    dim: int = 12
    least_texts: int = 2
    filters: tuple[int, ...] = (16, 4, 4)  # of width 1, 2, 3
    epochs: int = 16
    rate: float = 0.03
    word_rate: float = 1.0
    drop: float = 0.2
    spread: float = 0.03
    batch: int = 32
    per_class: int = SAMPLE_PER_CLASS
    least_for_threshold: int = 20
    folds: int = 2
    block: int = 1 << 16
    seed: int = 11


#: Letters of a word's stem.
STEM = 5


def tokens(arr: pa.Array, bits: int) -> tuple[np.ndarray, np.ndarray]:
    """Buckets of word and stem from 1 up (0 is padding), two columns, and where each text's words start."""
    cp, offs = tk.code_points(arr)
    inside = tk.word_table()[cp] if len(cp) else np.zeros(0, bool)
    starts, ends, at = tk.runs(inside, offs)
    if not len(starts):
        return np.zeros((0, 2), np.int32), at
    low = tk.lower_table()[cp]
    words = tk.run_hashes(low, starts, ends, tk.symbol_table(0x110000))
    stems = tk.mix64(tk.run_hashes(low, starts, np.minimum(ends, starts + STEM), tk.symbol_table(0x110000)))
    return (1 + np.stack([words, stems], 1) % np.uint64((1 << bits) - 1)).astype(np.int32), at


@dataclass(frozen=True)
class Model:
    bits: int
    filters: tuple[int, ...]
    row_of: np.ndarray  # row of the table for each bucket; 0 stands for padding and for words that training hardly saw
    table: np.ndarray  # row x (position of each width, filter)
    shift: np.ndarray  # bias of each filter
    out: np.ndarray
    bias: float
    block: int
    thresholds: dict = field(default_factory=dict)

    def response(self, rows: np.ndarray, n: int, width: int, col: int) -> np.ndarray:
        """Of the first n windows: sums of the table's rows."""
        f = self.filters[width - 1]
        act = rows[:n, col : col + f].copy()
        for j in range(1, width):
            act += rows[j : j + n, col + j * f : col + (j + 1) * f]
        return act

    def scores(self, arr: pa.Array) -> np.ndarray:
        ids, at = tokens(arr, self.bits)
        wide = len(self.filters)
        # each text is followed by padding, so that no window sees two texts
        doc = tk.segment_ids(at)
        line = np.zeros((len(ids) + (len(arr) + 1) * (wide - 1) + 1, 2), np.int32)
        line[np.arange(len(ids)) + doc * (wide - 1)] = self.row_of[ids]
        begin = at + np.arange(len(at)) * (wide - 1)
        padding = np.ones(len(line), bool)  # windows that start in padding count for no text
        padding[np.arange(len(ids)) + doc * (wide - 1)] = False
        best = np.zeros((len(arr), sum(self.filters)), np.float32)
        filled = np.flatnonzero(np.diff(at) > 0)
        for a in range(0, len(line) - wide + 1, self.block):
            b = min(a + self.block, len(line) - wide + 1)
            seg = filled[(begin[filled] < b) & (begin[filled] + np.diff(at)[filled] > a)]
            if not len(seg):
                continue
            cut = np.maximum(begin[seg], a) - a
            part = line[a : b + wide - 1]
            rows = self.table[part[:, 0]] + self.table[part[:, 1]]
            col = done = 0
            for k, f in enumerate(self.filters):
                act = self.response(rows, b - a, k + 1, col)
                act[padding[a:b]] = -1e9
                top = np.maximum.reduceat(act, cut, axis=0) + self.shift[done : done + f]
                best[seg, done : done + f] = np.maximum(best[seg, done : done + f], top)
                col, done = col + (k + 1) * f, done + f
        z = best @ self.out + self.bias
        return 1.0 / (1.0 + np.exp(-np.clip(z.astype(np.float64), -60, 60)))


def train(texts: list[np.ndarray], y: np.ndarray, p: Params) -> Model:
    """Gradient descent over small batches; texts are arrays of word and stem buckets.

    Buckets seen in too few texts have no vector.  Filters and output weights take steps
    scaled by their past gradients; vectors take plain steps, so frequent words learn most.
    """
    rng = np.random.default_rng(p.seed)
    seen_in = np.zeros(1 << p.bits, np.int64)
    for t in texts:
        seen_in[np.unique(t)] += 1
    seen_in[0] = 0
    known = np.flatnonzero(seen_in >= p.least_texts)
    row_of = np.zeros(1 << p.bits, np.int32)
    row_of[known] = np.arange(1, len(known) + 1)
    texts = [row_of[t] for t in texts]
    wide, nf = len(p.filters), sum(p.filters)
    first = np.concatenate([[0], np.cumsum(p.filters)])
    share = (y.sum() + 1.0) / (len(y) + 2.0)
    par = {
        "vec": rng.normal(0, p.spread, (len(known) + 1, p.dim)).astype(np.float32),
        "out": np.where(np.arange(nf) % 4 == 3, -0.3, 0.5).astype(np.float32),
        "shift": np.zeros(nf, np.float32),
        "bias": np.full(1, np.log(share / (1 - share)), np.float32),
    }
    par["vec"][0] = 0
    for k, f in enumerate(p.filters):
        par[f"w{k}"] = rng.normal(0, 0.5, (k + 1, p.dim, f)).astype(np.float32)
    past = {k: np.full_like(v, 1e-3) for k, v in par.items() if k != "vec"}
    epochs = p.epochs if len(set(y.tolist())) == 2 else 0
    if not epochs:
        par["out"][:] = 0

    def step(name, grad):
        past[name] += grad * grad
        par[name] -= p.rate * grad / np.sqrt(past[name])

    cost = len(y) / (2.0 * np.maximum(1, np.bincount(y, minlength=2)))
    for _ in range(epochs):
        order = rng.permutation(len(y))
        for s in range(0, len(order), p.batch):
            pick = order[s : s + p.batch]
            size = np.array([max(1, len(texts[i])) + wide - 1 for i in pick])
            begin = np.concatenate([[0], np.cumsum(size)])
            line, padding = np.zeros((begin[-1] + wide - 1, 2), np.int32), np.ones(begin[-1], bool)
            for i, a in zip(pick, begin[:-1], strict=True):
                line[a : a + len(texts[i])] = texts[i]
                padding[a : a + len(texts[i])] = False
            line[rng.random(len(line)) < p.drop] = 0
            x = par["vec"][line[:, 0]] + par["vec"][line[:, 1]]
            n = begin[-1]
            best, where = np.zeros((len(pick), nf), np.float32), np.zeros((len(pick), nf), np.int64)
            doc = np.repeat(np.arange(len(pick)), size)
            for k, f in enumerate(p.filters):
                act = sum(x[j : j + n] @ par[f"w{k}"][j] for j in range(k + 1)) + par["shift"][first[k] : first[k + 1]]
                act[padding] = -9
                top = np.maximum.reduceat(act, begin[:-1], axis=0)
                hit = act == top[doc]
                for c in range(f):
                    rows = np.flatnonzero(hit[:, c])
                    where[:, first[k] + c] = rows[np.unique(doc[rows], return_index=True)[1]]
                best[:, first[k] : first[k + 1]] = top
            live = best > 0
            pooled = np.where(live, best, 0)
            prob = 1 / (1 + np.exp(-np.clip(pooled @ par["out"] + par["bias"][0], -30, 30)))
            slope = ((prob - y[pick]) * cost[y[pick]] / len(pick)).astype(np.float32)
            back = slope[:, None] * par["out"][None, :] * live
            step("out", pooled.T @ slope)
            step("bias", np.array([slope.sum()], np.float32))
            step("shift", back.sum(0))
            touched, grads = [], []
            for k in range(wide):
                g, pos = back[:, first[k] : first[k + 1]], where[:, first[k] : first[k + 1]]
                gw = np.zeros_like(par[f"w{k}"])
                for j in range(k + 1):
                    at = pos + j
                    gw[j] = np.einsum("bfd,bf->df", x[at], g)
                    own = (g[:, :, None] * par[f"w{k}"][j].T[None, :, :]).reshape(-1, p.dim)
                    for c in (0, 1):
                        touched.append(line[at, c].ravel())
                        grads.append(own)
                step(f"w{k}", gw)
            np.subtract.at(par["vec"], np.concatenate(touched), p.word_rate * np.concatenate(grads))
            par["vec"][0] = 0
    table = np.concatenate([par["vec"] @ par[f"w{k}"][j] for k in range(wide) for j in range(k + 1)], axis=1)
    return Model(p.bits, p.filters, row_of, table.astype(np.float32), par["shift"], par["out"], float(par["bias"][0]), p.block)


def best_threshold(score: np.ndarray, y: np.ndarray) -> float:
    """The middle of the gap between scores at which the F1 measure is largest; of equals, the one nearest to a half."""
    order = np.argsort(-score, kind="stable")
    s, hit = score[order], np.cumsum(y[order])
    f1 = 2 * hit / (np.arange(1, len(s) + 1) + max(1, y.sum()))
    gap = np.flatnonzero(np.append(s[:-1] > s[1:], True))
    mid = (s[gap] + np.append(s[1:], 0.0)[gap]) / 2
    top = f1[gap] >= f1[gap].max() - 1e-12
    return float(min(mid[top], key=lambda v: abs(v - 0.5)))


def _sample_rows(batches, bits: int):
    for batch in batches:
        for part in tk.slices(batch, "text"):
            ids, at = tokens(part.column("text"), bits)
            packed = [ids[a:b].tobytes() for a, b in zip(at[:-1], at[1:], strict=True)]
            yield pa.RecordBatch.from_arrays([part.column("doc_id").cast(pa.int64()), part.column("y").cast(pa.int32()), part.column("lang").cast(pa.string()), pa.array(packed, pa.binary())], names=["doc_id", "y", "lang", "words"])


def fit(docs: DataFrame, labels: DataFrame, p: Params = Params(), label: str = "toxic") -> Model:
    """The network learns from the whole sample; thresholds are set on scores of texts that their network hasn't seen.

    For these the sample is dealt into ``folds`` by a hash of the id, and each fold is scored by a network trained on the others.
    """
    sample = learn.labelled_sample(docs, labels, label, p.per_class).select("doc_id", "y", "lang", "text")
    bits = p.bits
    rows = sample.mapInArrow(lambda it: _sample_rows(it, bits), "doc_id long, y int, lang string, words binary").toArrow().to_pandas()
    rows = rows.sort_values("doc_id", kind="stable").drop_duplicates("doc_id")
    texts, y = [np.frombuffer(b, np.int32).reshape(-1, 2) for b in rows["words"]], rows["y"].to_numpy(np.int64)
    model = train(texts, y, p)
    got = unseen_scores(texts, y, rows["doc_id"].to_numpy(np.int64), p)
    lang = rows["lang"].fillna("").to_numpy()
    common = best_threshold(got, y) if len(set(y.tolist())) == 2 else 0.5
    limits = {"": common}
    for one in sorted(set(lang.tolist())):
        own = lang == one
        if min(y[own].sum(), (1 - y[own]).sum()) >= p.least_for_threshold:
            limits[one] = best_threshold(got[own], y[own])
    model.thresholds.update(limits)
    del rows, texts
    learn.release()
    return model


def unseen_scores(texts: list[np.ndarray], y: np.ndarray, ids: np.ndarray, p: Params) -> np.ndarray:
    """Each text's score by a network that learned from the other folds."""
    fold = (tk.mix64(ids.astype(np.uint64)) % np.uint64(p.folds)).astype(int)
    out = np.zeros(len(texts))
    for k in range(p.folds):
        own = np.flatnonzero(fold == k)
        if len(own):
            rest = np.flatnonzero(fold != k)
            model = train([texts[i] for i in rest], y[rest], p)
            out[own] = [_score_ids(model, texts[i]) for i in own]
    return out


def _score_ids(m: Model, ids: np.ndarray) -> float:
    """The score of one text that is already buckets; agrees with ``Model.scores``."""
    z, col, done = m.bias, 0, 0
    part = m.row_of[np.concatenate([ids.reshape(-1, 2), np.zeros((len(m.filters), 2), np.int32)])]
    rows = m.table[part[:, 0]] + m.table[part[:, 1]]
    for k, f in enumerate(m.filters):
        if len(ids):
            top = m.response(rows, len(ids), k + 1, col).max(0) + m.shift[done : done + f]
            z += float(np.maximum(0, top) @ m.out[done : done + f])
        col, done = col + (k + 1) * f, done + f
    return 1 / (1 + np.exp(-np.clip(z, -60, 60)))


def classify(docs: DataFrame, labels: DataFrame, threshold: float = 0.5, p: Params = Params()) -> DataFrame:
    """doc_id, held_out, score, predicted, and flagged by the language's own threshold, for every document."""
    model = fit(docs, labels, p)
    shared = share(docs.sparkSession, model)  # 2**bits row numbers and the table of words seen in training
    lang = F.col("lang") if "lang" in docs.columns else F.lit(None).cast("string")

    def run(batches):
        for batch in batches:
            for part in tk.slices(batch, "text"):
                got = pa.array(shared.value.scores(part.column("text")), pa.float64())
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), part.column("lang"), got], names=["doc_id", "lang", "score"])

    base = docs.select("doc_id", lang.cast("string").alias("lang"), "text")
    scored = base.mapInArrow(run, base.select("doc_id", "lang").schema.add("score", "double"))
    limit = F.lit(model.thresholds[""])
    for one, value in model.thresholds.items():
        if one:
            limit = F.when(F.col("lang") == one, F.lit(value)).otherwise(limit)
    return scored.select("doc_id", learn.held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"), (F.col("score") >= limit).alias("flagged"))
