"""Operator 10: mixing sources to target weights by hierarchical budgets.

Leaves are (domain, language, source).  A leaf's capacity is its tokens times the most epochs
that a text may be seen; a node's is the sum of its children's.  From the root down, a
node's budget is shared among its children in proportion to their weights; a child that can't
use its share keeps its capacity, and what it leaves goes to its siblings.  A parent never
gets more than its children can use, so shortages reach its own siblings only after its children are full.

A leaf's budget buys whole seeded epochs and then a prefix, in tokens, of the next epoch's
order (by a keyed digest of seed, epoch and id).  The prefix ends before the first text that doesn't fit.
It is found without sorting a leaf: sums of tokens by ranges of the digest
place the end in one range, which is divided again, and only the last range is ordered.  Texts are then picked by a
comparison with their leaf's last digest: no shuffle of texts.  What is broadcast has one
row for each leaf and is left to Spark's size check.

Edges: a null or empty text has no tokens and costs nothing; null labels form the label
``(none)``; weights not given are 1; a weight of 0 gives nothing; repeated rows
share their digest and go in or stay out together; an empty table gives no rows.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .scratch import Scratch, Shield

NONE = "(none)"


@dataclass(frozen=True)
class Params:
    #: Weights by level and label; whole numbers up to 10,000.
    weights: dict = field(default_factory=lambda: {"domain": {"d0": 5, "d1": 3, "d2": 2}, "lang": {"en": 6, "de": 2, "fr": 1, "es": 1}, "source": {}})
    percent: int = 60  # the root's budget as a share of all tokens
    epochs: int = 2  # times a text may be seen
    seed: int = 17
    digits: int = 2  # hexadecimal digits of the digest by which a range is divided
    rounds: int = 3  # times that a range is divided


LEVELS = ("domain", "lang", "source")


def domain_of(source: Column) -> Column:
    """The default domains: sources by the number they end in."""
    number = F.regexp_extract(F.coalesce(source, F.lit("")), "([0-9]{1,9})$", 1)
    return F.when(number == "", NONE).otherwise(F.concat(F.lit("d"), F.pmod(number.cast("bigint"), F.lit(3)).cast("string")))


def _digest(seed: int, epoch: Column, doc_id: Column) -> Column:
    return F.md5(F.concat_ws(":", F.lit(str(seed)), epoch.cast("string"), F.coalesce(doc_id.cast("string"), F.lit(""))))


def leveled(docs: DataFrame) -> DataFrame:
    """Adds _domain, _lang, _source and _tokens."""
    text = F.coalesce("text", F.lit(""))
    return docs.withColumns({"_domain": domain_of(F.col("source")), "_lang": F.coalesce("lang", F.lit(NONE)), "_source": F.coalesce("source", F.lit(NONE)), "_tokens": F.regexp_count(text, F.lit(r"[^\x20\x09-\x0D]+")).cast("long")})


def _share(children: DataFrame, parent: list[str], level: str, weights: dict) -> DataFrame:
    """Shares each parent's ``budget`` among its children by weight, none above its ``cap``."""
    weight = F.lit(1)
    for label, w in weights.items():
        weight = F.when(F.col(level) == label, F.lit(int(w))).otherwise(weight)
    rows = children.withColumn("w", weight.cast("long")).withColumn("cap", F.when(F.col("w") > 0, F.col("cap")).otherwise(F.lit(0).cast("long")))
    ratio = F.when(F.col("w") > 0, F.col("cap").cast("double") / F.col("w").cast("double")).otherwise(F.lit(-1.0))
    # fullest first: a child is full if its fair share of what is left after fuller ones reaches its capacity
    by = Window.partitionBy(*parent) if parent else Window.partitionBy(F.lit(0))
    up = by.orderBy("ratio", level)
    rows = rows.withColumn("ratio", ratio)
    rows = rows.withColumns({"before": F.coalesce(F.sum("cap").over(up.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)), "w_rest": F.sum("w").over(up.rowsBetween(0, Window.unboundedFollowing))})
    rows = rows.withColumn("full", F.col("cap") * F.col("w_rest") <= F.col("w") * (F.col("budget") - F.col("before")))
    rows = rows.withColumns({"c_full": F.coalesce(F.sum(F.when(F.col("full"), F.col("cap"))).over(by), F.lit(0)), "w_left": F.coalesce(F.sum(F.when(~F.col("full"), F.col("w"))).over(by), F.lit(0))})
    quota = F.when(F.col("full"), F.col("cap")).when(F.col("w_left") > 0, F.expr("(w * (budget - c_full)) div w_left")).otherwise(F.lit(0).cast("long"))
    return rows.withColumn("budget", quota).select(*parent, level, "cap", "budget")


def budgets(supply: DataFrame, p: Params) -> DataFrame:
    """domain, lang, source, supply, budget from leaves with their supply."""
    leaves = supply.withColumn("cap", F.col("supply") * p.epochs)
    got = None
    for i, level in enumerate(LEVELS):
        keys, parent = list(LEVELS[: i + 1]), list(LEVELS[:i])
        children = leaves.groupBy(*keys).agg(F.sum("cap").alias("cap"), F.sum("supply").alias("supply"))
        if got is None:
            # a row for each domain at most, so one window is enough for the total
            children = children.withColumn("budget", F.expr(f"(sum(supply) OVER ()) * {p.percent} div 100"))
        else:
            children = children.join(got.drop("cap"), parent)
        got = _share(children, parent, level, p.weights.get(level, {}))
    return got.join(supply, list(LEVELS)).select(*LEVELS, "supply", "budget")


def plan(docs: DataFrame, p: Params, scratch: Scratch) -> DataFrame:
    """For each leaf: whole epochs and the last digest of the next one (null: none of it)."""
    light = leveled(docs).select("doc_id", F.col("_domain").alias("domain"), F.col("_lang").alias("lang"), F.col("_source").alias("source"), F.col("_tokens").alias("tokens"))
    light = scratch.keep("light", light)
    leaf = list(LEVELS)
    supply = scratch.keep("supply", light.groupBy(*leaf).agg(F.sum("tokens").alias("supply")))
    quota = budgets(supply, p).withColumn("whole", F.when(F.col("supply") > 0, F.expr("budget div supply")).otherwise(F.lit(0)).cast("int"))
    quota = scratch.keep("quota", quota.withColumn("rest", F.col("budget") - F.col("whole") * F.col("supply")))
    keyed = light.join(quota.select(*leaf, "whole", "rest"), leaf).withColumn("digest", _digest(p.seed, F.col("whole"), F.col("doc_id")))
    # narrow the end down: sums by the next digits of the digest, inside the range found so far
    edge = quota.where(F.col("rest") < F.col("supply")).select(*leaf, F.lit("").alias("range"), F.lit(0).cast("long").alias("before"))
    for i in range(1, p.rounds + 1):
        inside = keyed.join(edge, leaf).where(F.expr("startswith(digest, range)"))
        sums = inside.groupBy(*leaf, F.substring("digest", 1, i * p.digits).alias("range"), "before", "rest").agg(F.sum("tokens").alias("tokens"))
        run = Window.partitionBy(*leaf).orderBy("range").rowsBetween(Window.unboundedPreceding, 0)
        sums = sums.withColumn("upto", F.col("before") + F.sum("tokens").over(run)).where(F.col("upto") > F.col("rest"))
        edge = scratch.keep(f"edge{i}", sums.groupBy(*leaf).agg(F.min_by(F.struct("range", (F.col("upto") - F.col("tokens")).alias("before")), "range").alias("e")).select(*leaf, "e.*"))
    inside = keyed.join(edge, leaf).where(F.expr("startswith(digest, range)"))
    inside = inside.withColumn("upto", F.col("before") + F.sum("tokens").over(Window.partitionBy(*leaf).orderBy("digest").rangeBetween(Window.unboundedPreceding, 0)))
    last = inside.where(F.col("upto") <= F.col("rest")).groupBy(*leaf).agg(F.max("digest").alias("last"))
    ends = edge.select(*leaf, "range").join(last, leaf, "left").withColumn("last", F.coalesce("last", "range"))
    out = quota.select(*leaf, "whole", "supply", "rest", "budget").join(ends.select(*leaf, "last"), leaf, "left")
    # "g" follows every hexadecimal digit: all of the order
    return scratch.keep("plan", out.withColumn("last", F.coalesce("last", F.lit("g"))))


def mix(docs: DataFrame, p: Params = Params()) -> DataFrame:
    """The picked texts with all their columns and ``mix_epoch`` (from 0), one row for each time a text is seen."""
    scratch = Scratch(docs.sparkSession, "mix")
    leaves = plan(docs, p, scratch).select(*[F.col(c).alias(f"_{c}") for c in LEVELS], F.col("whole").alias("_whole"), F.col("last").alias("_last"))
    shield = Shield(docs, "doc_id", "text", "lang", "source")
    base = shield.inside.withColumns({"_domain": domain_of(F.col("source")), "_lang": F.coalesce("lang", F.lit(NONE)), "_source": F.coalesce("source", F.lit(NONE))})
    got = base.join(leaves, ["_domain", "_lang", "_source"])
    extra = _digest(p.seed, F.col("_whole"), F.col("doc_id")) <= F.col("_last")
    times = F.col("_whole") + F.when((F.col("_whole") < p.epochs) & extra, 1).otherwise(0)
    got = got.withColumn("_times", times).where("_times > 0").withColumn("mix_epoch", F.explode(F.sequence(F.lit(0), F.col("_times") - 1)))
    return shield.restore(got, "mix_epoch")
