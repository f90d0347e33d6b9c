"""Every operator and every stage on nulls, empty and very long texts, ties, repeated rows, no rows, and clashing column names."""

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from warpscan.llm import decontam, entry, neardup, quality, secrets

TEXTS = [None, "", " ", "\n\t", "a", "A", "ÀÉ ß 漢字 🎉", "x" * 40_000, "w " * 15_000, "the same words again " * 9, "the same words again " * 9]
CLASH = ("score", "_found", "_pieces", "bucket", "component_id", "_hit", "_kept_id", "root", "h1", "regs", "digest", "whole", "last", "n", "kind", "id", "v", "shard", "rest", "_names", "value")


def tables(spark, empty: bool):
    """Small versions of all tables with what is odd in them."""
    docs = [(i, t, None if i % 3 == 0 else "en", None if i % 4 == 0 else f"src{i % 2}", None if t is None else len(t)) for i, t in enumerate(TEXTS)]
    docs += [docs[4], docs[9], (None, "words without an id", "en", "src1", 19), (-3, "one two three", None, None, None), (2**62, "one two three", "en", "src1", 13)]
    pages = [(0, None, None), (1, "", ""), (2, "nothing", "x"), (3, "http://" + "h." * 2000 + "com/" + "p/" * 20_000, "x"), (3, "http://A.org/es/1?q", "x"), (None, "http://a.org", "y"), (-7, "http://a.org", "y"), (2**62, "http://a.org", None), (0, None, None)]
    vectors = [(0, [1.0, 0.0]), (0, [1.0, 0.0]), (50, [1.0, 0.0]), (100, [1.0, 0.0]), (1, None), (2, []), (3, [0.0, 0.0]), (4, [None, 1.0]), (5, [float("nan"), 1.0]), (6, [1.0, 1.0, 1.0]), (None, [1.0, 2.0]), (150, [0.0, 1.0])]
    made = {
        "documents": spark.createDataFrame(docs, "doc_id long, text string, lang string, source string, n_chars long"),
        "pages": spark.createDataFrame(pages, "page_id long, url string, html string"),
        "embeddings": spark.createDataFrame(vectors, "vec_id long, embedding array<float>"),
        "benchmark": spark.createDataFrame([(1, "some quite long benchmark item of many words that nobody else has"), (2, None), (3, ""), (None, "x"), (1, "again the first")], "item_id long, text string"),
        "labels": spark.createDataFrame([(i, i % 2, None if i == 3 else (i + 1) % 2) for i in range(8)] + [(None, 1, 1), (4, 0, 0)], "doc_id long, quality int, toxic int"),
    }
    out = {}
    for name, df in made.items():
        for c in CLASH:
            if c not in df.columns:
                df = df.withColumn(c, F.lit("clash"))
        out[name] = df.limit(0) if empty else df
    return out


@pytest.fixture(scope="module", params=[False, True], ids=["odd", "empty"])
def folder(request, spark, tmp_path_factory):
    home = tmp_path_factory.mktemp("odd")
    for name, df in tables(spark, request.param).items():
        df.write.parquet(str(home / f"{name}.parquet"))
    return str(home), request.param


@pytest.mark.parametrize("name", sorted(entry.QUERIES))
def test_queries(spark, folder, name):
    home, empty = folder
    got = entry.QUERIES[name](spark, home)
    rows = got.collect()
    assert len(set(got.columns)) == len(got.columns)
    whole = {"op1_quality": "documents", "op2_toxicity": "documents", "op3_near_duplicates": "documents", "op5_url_filter": "pages", "op7_pii": "documents", "op8_warc": "pages"}
    if name in whole:
        assert len(rows) == (0 if empty else tables(spark, False)[whole[name]].count())
    if empty:
        assert not rows
    elif name == "op9_nearest":
        assert {(r.query_id, r["rank"], r.vec_id) for r in rows if r.query_id == 0} == {(0, 1, 50), (0, 2, 100), (0, 3, 150)}


@pytest.mark.parametrize("name", [n for n, _ in corpus_pipeline.STAGES])
def test_stages(spark, folder, name):
    home, empty = folder
    docs = spark.read.parquet(f"{home}/documents.parquet")
    got = dict(corpus_pipeline.STAGES)[name](spark, docs, home)
    rows = got.collect()
    assert got.columns[: len(docs.columns)] == docs.columns
    if empty:
        assert not rows
    elif name in ("decontamination", "secrets"):
        assert sorted(str(r.text) for r in rows) == sorted(str(r.text) for r in docs.collect())
    elif name == "near_duplicates":
        ids = [r.doc_id for r in rows]
        assert None in ids and 5 not in ids and 10 not in ids and 2**62 not in ids and len(ids) == len(set(ids))


def test_stages_against_plain_computations(spark, sf):
    """Each stage on the given documents, judged by its own rule."""
    docs = spark.read.parquet(f"{sf}/documents.parquet").cache()
    texts = {r.doc_id: r.text or "" for r in docs.collect()}
    stages = dict(corpus_pipeline.STAGES)
    kept = lambda name: {r.doc_id for r in stages[name](spark, docs, sf).select("doc_id").collect()}
    model = quality.fit(docs, spark.read.parquet(f"{sf}/labels.parquet"))
    import pyarrow as pa

    ids = sorted(texts)
    score = model.scores(pa.array([texts[i] for i in ids]))
    assert kept("quality") == {i for i, s in zip(ids, score) if s >= 0.3}
    from .test_ops import brute_groups

    assert kept("near_duplicates") == {i for i, (_, root) in brute_groups([(i, texts[i]) for i in ids], 5, 80).items() if root == i}
    left = kept("decontamination")
    words = lambda t: decontam.words(pa.array([t]))[0].tolist()
    items = [w for w in (words(r.text or "") for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()) if w]
    for i in ids:
        own = words(texts[i])
        if i not in left:  # some item is there at least by half
            assert max(decontam.lcs(w, own) / len(w) for w in items) >= 0.5
        elif own:
            joined = np.array(own, np.uint64).tobytes()
            assert not any(np.array(w, np.uint64).tobytes() in joined for w in items if len(w) > 5)
    found = {(r.doc_id, r["at"], r.length) for r in secrets.scan(docs).collect()}
    red = {r.doc_id: r.text or "" for r in stages["secrets"](spark, docs, sf).collect()}
    for i in ids:
        want, end = "", 0
        for _, at, length in sorted(f for f in found if f[0] == i):
            want, end = want + texts[i][end:at] + secrets.MASK, at + length
        assert red[i] == want + texts[i][end:]
    mixed = stages["mixing"](spark, docs, sf)
    assert mixed.columns == [*docs.columns, "mix_epoch"] and mixed.count() > 0
    assert neardup.groups(docs).count() == len(texts)
