"""Labelled samples for the classifiers: bounded, deterministic, balanced by hash order."""

from __future__ import annotations

import gc

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textkernel as tk


def held_out(doc_id):
    """True for the fifth of all ids that no model may learn from."""
    return F.coalesce(F.pmod(F.crc32(doc_id.cast("string")), F.lit(5)) == 0, F.lit(False))


def labelled_sample(docs: DataFrame, labels: DataFrame, label: str, per_class: int) -> DataFrame:
    """At most per_class labelled texts of either class: doc_id, text, lang, y.

    The rows are the first in the order of a hash of their id among those that are not held
    out, so the sample is the same at every partitioning.  A null label or id counts as no
    label; an id with several labels has the smallest.  The chosen ids (2 * per_class at most,
    which bounds the broadcast) are joined to the documents without a shuffle of the texts.
    """
    known = labels.select("doc_id", F.col(label).cast("int").alias("y"))
    known = known.where(F.col("doc_id").isNotNull() & F.col("y").isin(0, 1) & ~held_out(F.col("doc_id")))
    known = known.groupBy("doc_id").agg(F.min("y").alias("y"))
    picked = None
    for y in (0, 1):
        part = known.where(F.col("y") == y).orderBy(F.xxhash64("doc_id"), "doc_id").limit(per_class)
        picked = part if picked is None else picked.unionByName(part)
    lang = F.col("lang") if "lang" in docs.columns else F.lit(None).cast("string")
    return docs.select("doc_id", "text", lang.alias("lang")).join(F.broadcast(picked), "doc_id")


def release() -> None:
    """Gives memory that a fit used on the driver back to the system: a driver runs many fits one after another."""
    gc.collect()
    tk.release()
