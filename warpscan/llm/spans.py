"""Native helpers to look at and replace all matches of a pattern in a text, with their surroundings.

``split`` and ``regexp_extract_all`` walk a text in the same way, so match i lies between
pieces i and i + 1; no function of Python or the pandas interface runs.
"""

from __future__ import annotations


from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def with_matches(df: DataFrame, pattern: str, quick: str, text: str = "text", wider: tuple[str, str] | None = None) -> DataFrame:
    """Adds _pieces and _found.  Texts in which ``quick`` (a cheaper, wider pattern) finds nothing are one piece.

    ``wider`` is a condition (a pattern) and the pattern that holds instead for texts in which it is found.
    """
    base = F.coalesce(text, F.lit(""))
    if wider is None:
        which = F.when(base.rlike(quick), 1).otherwise(0)
    else:
        which = F.when(base.rlike(quick), F.when(base.rlike(wider[0]), 2).otherwise(1)).otherwise(0)
    df = df.withColumn("_which", which)
    found, pieces = F.array().cast("array<string>"), F.array(base)
    for i, p in enumerate([pattern] if wider is None else [pattern, wider[1]]):
        found = F.when(F.col("_which") == i + 1, F.regexp_extract_all(base, F.lit(p), F.lit(0))).otherwise(found)
        pieces = F.when((F.col("_which") == i + 1) & (F.size("_found") > 0), F.split(base, p, -1)).otherwise(pieces)
    return df.withColumn("_found", found).withColumn("_pieces", pieces).drop("_which")


def around(left: int, right: int) -> Column:
    """For each match a struct: found, before, after (that many characters), and at (characters before it)."""
    lengths = F.transform("_pieces", lambda p: F.length(p))
    found_len = F.transform("_found", lambda p: F.length(p))

    def one(m: Column, i: Column) -> Column:
        prior = F.aggregate(F.slice(lengths, F.lit(1), i + 1), F.lit(0), lambda a, x: a + x) + F.aggregate(F.slice(found_len, F.lit(1), i), F.lit(0), lambda a, x: a + x)
        before, after = F.get("_pieces", i), F.get("_pieces", i + 1)
        return F.struct(m.alias("found"), F.right(before, F.lit(left)).alias("before"), F.left(after, F.lit(right)).alias("after"), prior.alias("at"))

    return F.transform("_found", one)


def joined(replaced: Column) -> Column:
    """The text with match i replaced by element i."""
    return F.concat_ws("", F.transform("_pieces", lambda p, i: F.concat(p, F.coalesce(F.get(replaced, i), F.lit("")))))


def let(value: Column, fn) -> Column:
    """fn(value), with value made once a row however often fn uses it: a plain column would be put in place of each use."""
    return F.get(F.transform(F.array(value), fn), F.lit(0))


def first_of(options: list[tuple[Column, Column]], otherwise: Column) -> Column:
    """The value of the first condition that holds."""
    out = otherwise
    for condition, value in reversed(options):
        out = F.when(condition, value).otherwise(out)
    return out


def rewritten(df: DataFrame, changed: Column, text: Column) -> DataFrame:
    """Puts the new text in place of changed ones, and its length into n_chars where there is such a column."""
    df = df.withColumn("_new", F.when(changed, text).otherwise(F.col("text")))
    if "n_chars" in df.columns:
        df = df.withColumn("n_chars", F.when(changed, F.length("_new").cast(df.schema["n_chars"].dataType)).otherwise(F.col("n_chars")))
    return df.withColumn("text", F.col("_new"))
