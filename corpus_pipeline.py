"""The training-data pipeline: quality, near duplicates, benchmark leaks, secrets, mixture.

Each stage is a function of (spark, docs, sf_dir) and works on all documents that the stage
before kept.  Stages return the columns of documents; the last adds ``mix_epoch``, the
pass (from 0) in which a text is seen.

Edges, in every stage: an empty table gives no rows; a null text counts as empty and stays null; texts are read whole whatever their
length; columns that a stage doesn't know pass through it under their own names.  What a stage does with null ids and repeated rows is
said at the stage.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from warpscan.llm import decontam, mixing, neardup, quality, secrets
from warpscan.llm.scratch import Scratch, scope


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def keep_good_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with a score under 0.3 go.  Ids play no part; repeated rows have the same score, and stay or go together."""
    return quality.keep_good(docs, _table(spark, sf_dir, "labels"))


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near copies (five-word shingles, similarity 0.8 or more), the smallest id stays.

    Empty texts are no copies of each other.  Of rows with the same id one stays; rows without an id stay.
    """
    return neardup.drop_copies(docs)


def drop_benchmark_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a benchmark item go: an id with all its rows.  Rows without an id stay."""
    return decontam.drop_contaminated(docs, _table(spark, sf_dir, "benchmark"))


def mask_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Confirmed secrets are masked in the texts, and n_chars is counted again.  No row goes."""
    return secrets.redact(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents are picked by the budgets of domains, languages and sources, a row for each pass; ties in the seeded order (repeated
    rows, null ids) are taken or left together.
    """
    return mixing.mix(docs)


STAGES = [
    ("quality", keep_good_quality),
    ("near_duplicates", drop_near_copies),
    ("decontamination", drop_benchmark_leaks),
    ("secrets", mask_secrets),
    ("mixing", mix_sources),
]

#: Learned scores, register bands and latent vectors have no SQL form; the tests hold each stage against a plain computation of its decision.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages in order, each written and read again; what a stage needed besides goes when it is written."""
    scratch = Scratch(spark, "pipeline")
    docs = _table(spark, sf_dir, "documents")
    for i, (name, stage) in enumerate(STAGES):
        with scope():
            docs = scratch.keep(name, stage(spark, docs, sf_dir))
        if i:
            scratch.drop(STAGES[i - 1][0])
    return docs
