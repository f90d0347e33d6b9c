"""Operator 1: quality scores from supervised subword embeddings.

A text becomes the mean of learned vectors of its hashed features: each word, each pair of
neighbouring words, and each character n-gram inside a word (word edges count as symbols).
A pair of equal words backs off to one common feature, so repetition of unseen words is seen.
A softmax over the mean gives the class.  Training is plain numpy stochastic gradient descent
over a bounded sample of labelled texts.

At scoring, mean and softmax of two classes are linear in the features until the last step,
so each feature's vector is folded with the output weights into one number.  The scan is one
map over Arrow slices: no shuffle, memory bounded by the slice.

Edges: a null or empty text has no features and gets the score of the bias alone; very long
texts are read whole; repeated rows are scored alike; an empty table gives no rows; with no
labelled rows of some class the score is the smoothed share of label 1.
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

#: Texts of either class that training may see.
SAMPLE_PER_CLASS = 800
NGRAMS = (3, 4)


@dataclass(frozen=True)
class Params:
    bits: int = 17
    dim: int = 10
    epochs: int = 8
    rate: float = 0.5
    per_class: int = SAMPLE_PER_CLASS
    seed: int = 7


def features(arr: pa.Array, bits: int) -> list[tuple[np.ndarray, np.ndarray]]:
    """Hashed features in groups: (feature ids in text order, where each text's features start)."""
    cp, offs = tk.code_points(arr)
    inside = ~tk.space_table()[cp] if len(cp) else np.zeros(0, bool)
    starts, ends, at = tk.runs(inside, offs)
    shift = np.uint64(64 - bits)
    table = tk.symbol_table(0x110000)
    words = tk.run_hashes(cp, starts, ends, table) if len(starts) else np.zeros(0, np.uint64)
    out = [((words >> shift).astype(np.int32), at)]
    if len(words) > 1:
        pair = np.where(words[:-1] == words[1:], np.uint64(0xA5A5), tk.mix64(words[:-1] * np.uint64(3) + words[1:]))
        pair = (pair * np.uint64(0x9E3779B97F4A7C15) >> shift).astype(np.int32)
        last = np.zeros(len(pair), bool)
        last[at[1:-1][(at[1:-1] > 0) & (at[1:-1] < len(words))] - 1] = True
        keep = np.flatnonzero(~last)
        out.append((pair[keep], np.searchsorted(keep, at)))
    if len(cp):
        coded = np.where(inside, table[cp], np.uint64(1))
        doc_of_last = np.zeros(len(cp) + 1, bool)
        doc_of_last[offs] = True
        for n in NGRAMS:
            if len(cp) < n:
                continue
            m = len(cp) - n + 1
            h, ok = coded[:m] * np.uint64(2 * n + 1), np.ones(m, bool)
            for k in range(1, n):
                h = h * np.uint64(0xD6E8FEB86659FD93) + coded[k : k + m]
                ok &= ~doc_of_last[k : k + m]
                if k < n - 1:
                    ok &= inside[k : k + m]
            keep = np.flatnonzero(ok)
            out.append(((h[keep] * np.uint64(0x9E3779B97F4A7C15) >> shift).astype(np.int32), np.searchsorted(keep, offs)))
    return out


def _sample_rows(batches, bits: int):
    for batch in batches:
        for part in tk.slices(batch, "text"):
            groups = features(part.column("text"), bits)
            packed = []
            for i in range(part.num_rows):
                ids, n = np.unique(np.concatenate([f[at[i] : at[i + 1]] for f, at in groups]), return_counts=True)
                packed.append(np.stack([ids.astype(np.int32), n.astype(np.int32)]).tobytes())
            yield pa.RecordBatch.from_arrays([part.column("doc_id").cast(pa.int64()), part.column("y").cast(pa.int32()), pa.array(packed, pa.binary())], names=["doc_id", "y", "bag"])


@dataclass(frozen=True)
class Model:
    """One number for each feature and a bias: log odds of label 1 are bias + mean of the features' numbers."""

    bits: int
    weight: np.ndarray
    bias: float

    def scores(self, arr: pa.Array) -> np.ndarray:
        total, count = np.zeros(len(arr)), np.zeros(len(arr), np.int64)
        for ids, at in features(arr, self.bits):
            run = np.concatenate([[0.0], np.cumsum(self.weight[ids], dtype=np.float64)])
            total += run[at[1:]] - run[at[:-1]]
            count += np.diff(at)
        z = self.bias + np.where(count > 0, total / np.maximum(count, 1), 0.0)
        return 1.0 / (1.0 + np.exp(-np.clip(z, -60, 60)))


def train(bags: list[np.ndarray], y: np.ndarray, p: Params) -> Model:
    """Stochastic gradient descent with a falling rate on vectors and softmax weights."""
    share = (y.sum() + 1.0) / (len(y) + 2.0)
    bias = np.array([np.log(1 - share), np.log(share)])
    if len(set(y.tolist())) < 2:
        return Model(p.bits, np.zeros(1 << p.bits), float(bias[1] - bias[0]))
    rng = np.random.default_rng(p.seed)
    vec = rng.uniform(-1 / p.dim, 1 / p.dim, (1 << p.bits, p.dim)).astype(np.float32)
    out = rng.normal(0, 0.3, (p.dim, 2)).astype(np.float32)
    cost = len(y) / (2.0 * np.bincount(y, minlength=2))
    steps, done = p.epochs * len(y), 0
    for _ in range(p.epochs):
        for i in rng.permutation(len(y)):
            rate = p.rate * (1 - done / steps) + 1e-3
            done += 1
            ids, n = bags[i]
            if not len(ids):
                continue
            part = (n / n.sum()).astype(np.float32)
            hidden = part @ vec[ids]
            z = hidden @ out + bias
            prob = np.exp(z - z.max())
            prob /= prob.sum()
            prob[y[i]] -= 1
            slope = (prob * cost[y[i]]).astype(np.float32)
            back = out @ slope
            out -= rate * np.outer(hidden, slope)
            bias -= 0.1 * rate * slope
            vec[ids] -= (rate * 20) * np.outer(part, back)
    return Model(p.bits, (vec @ (out[:, 1] - out[:, 0])).astype(np.float64), float(bias[1] - bias[0]))


def fit(docs: DataFrame, labels: DataFrame, p: Params = Params(), label: str = "quality") -> Model:
    sample = learn.labelled_sample(docs, labels, label, p.per_class).select("doc_id", "y", "text")
    bits = p.bits
    rows = sample.mapInArrow(lambda it: _sample_rows(it, bits), "doc_id long, y int, bag binary").toArrow().to_pandas()
    rows = rows.sort_values("doc_id", kind="stable").drop_duplicates("doc_id")
    bags = [np.frombuffer(b, np.int32).reshape(2, -1) for b in rows["bag"]]
    model = train(bags, rows["y"].to_numpy(np.int64), p)
    del rows, bags
    learn.release()
    return model


def score(docs: DataFrame, model: Model) -> DataFrame:
    """Adds ``score`` to every row of docs, in place of a former one; other columns pass through the map unchanged."""
    shared = share(docs.sparkSession, model)  # 2**bits numbers
    keep = [c for c in docs.columns if c != "score"]
    schema = docs.select(*keep).schema.add("score", "double")

    def run(batches):
        for batch in batches:
            for part in tk.slices(batch, "text"):
                got = pa.array(shared.value.scores(part.column("text")), pa.float64())
                yield pa.RecordBatch.from_arrays([*part.columns, got], names=[*part.schema.names, "score"])

    return docs.select(*keep).mapInArrow(run, schema)


def classify(docs: DataFrame, labels: DataFrame, threshold: float = 0.3, p: Params = Params()) -> DataFrame:
    """doc_id, held_out, score, predicted for every document."""
    got = score(docs.select("doc_id", "text"), fit(docs, labels, p))
    return got.select("doc_id", learn.held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))


def keep_good(docs: DataFrame, labels: DataFrame, threshold: float = 0.3, p: Params = Params()) -> DataFrame:
    """The documents whose score reaches the threshold, with the columns they came with."""
    shield = Shield(docs, "doc_id", "text")
    return shield.restore(score(shield.inside, fit(docs, labels, p)).where(F.col("score") >= threshold))
