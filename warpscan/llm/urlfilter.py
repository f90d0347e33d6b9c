"""Operator 5: URL filters by a trie over reversed host labels and path segments.

A rule is (verdict, host, path prefix).  It fits its host and all subdomains when the url's
path starts with the rule's.  The host trie is walked from the top-level label down; each
of its nodes may hold a trie over path segments, whose last segment may be a part of one.  Of
the rules that fit, the one with the longest host wins, then the longest path; of the same
host and path, block wins over allow.  Without a rule the verdict is the default.

The trie goes to every task once; its size is checked against ``most_rules``.  A larger rule
set is joined instead: each url is looked up under every suffix of its host (as many as it has
labels), in native expressions.

Edges: a null url or one without ``://`` has empty host and path, which no rule with a host
fits (one without a host fits every url whose path starts with its own); very long urls are read whole; repeated rows are judged alike; an empty table gives no rows.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .scratch import share

_LOW = {c: c + 32 for c in range(65, 91)}
#: Rules up to which the trie is broadcast.
MOST_RULES = 2_000_000


@dataclass(frozen=True)
class Rule:
    verdict: str
    host: str
    path: str

    @property
    def text(self) -> str:
        return self.host + self.path


@dataclass
class Paths:
    """Rules of one host by whole path segments; parts are unfinished last segments."""

    kids: dict = field(default_factory=dict)
    parts: dict = field(default_factory=dict)


@dataclass
class Hosts:
    kids: dict = field(default_factory=dict)
    paths: Paths | None = None


def build(rules: list[Rule]) -> Hosts:
    root = Hosts()
    for rule in rules:
        node = root
        for label in reversed(rule.host.split(".")) if rule.host else ():
            node = node.kids.setdefault(label, Hosts())
        node.paths = node.paths or Paths()
        *whole, part = rule.path.split("/")
        spot = node.paths
        for segment in whole:
            spot = spot.kids.setdefault(segment, Paths())
        if part not in spot.parts or rule.verdict == "block":
            spot.parts[part] = rule
    return root


def _longest(paths: Paths, segments: list[str]) -> Rule | None:
    best, node = None, paths
    for i, segment in enumerate(segments):
        fit = max((p for p in node.parts if segment.startswith(p)), key=len, default=None)
        if fit is not None:
            best = node.parts[fit]
        node = node.kids.get(segment) if i + 1 < len(segments) else None
        if node is None:
            break
    return best


def find(trie: Hosts, host: str, path: str) -> Rule | None:
    segments, best, node = path.split("/"), None, trie
    if node.paths:
        best = _longest(node.paths, segments)
    for label in reversed(host.split(".")) if host else ():
        node = node.kids.get(label)
        if node is None:
            break
        if node.paths and (got := _longest(node.paths, segments)):
            best = got
    return best


def split_url(url: str | None) -> tuple[str, str]:
    """Host in lower case (A-Z only) and path."""
    if url is None or (i := url.find("://")) < 0:
        return "", ""
    rest = url[i + 3 :]
    end = min((j for c in "?#" if (j := rest.find(c)) >= 0), default=len(rest))
    rest = rest[:end]
    slash = rest.find("/")
    host = rest if slash < 0 else rest[:slash]
    return host.translate(_LOW), "" if slash < 0 else rest[slash:]


def judge(pages: DataFrame, rules: list[Rule], default: str = "allow", key: str = "page_id", most_rules: int = MOST_RULES) -> DataFrame:
    """key, host, path, rule and verdict for every row with a url."""
    if len(rules) > most_rules:
        return judge_by_join(pages, pages.sparkSession.createDataFrame([(r.verdict, r.host, r.path) for r in rules], "verdict string, host string, path string"), default, key)
    shared = share(pages.sparkSession, build(rules))

    def run(batches):
        trie = shared.value
        for batch in batches:
            host, path, rule, verdict = [], [], [], []
            for url in batch.column("url").to_pylist():
                h, p = split_url(url)
                got = find(trie, h, p)
                host.append(h)
                path.append(p)
                rule.append(got and got.text)
                verdict.append(got.verdict if got else default)
            yield pa.RecordBatch.from_arrays([batch.column(key), *(pa.array(x, pa.string()) for x in (host, path, rule, verdict))], names=[key, "host", "path", "rule", "verdict"])

    base = pages.select(key, "url")
    schema = base.select(key).schema
    for c in ("host", "path", "rule", "verdict"):
        schema = schema.add(c, "string")
    return base.mapInArrow(run, schema)


def judge_by_join(pages: DataFrame, rules: DataFrame, default: str = "allow", key: str = "page_id") -> DataFrame:
    """As ``judge`` for rule sets of any size: rules are joined by host, never broadcast by force."""
    rest = F.when(F.instr("url", "://") > 0, F.expr("substring(url, instr(url, '://') + 3)")).otherwise("")
    rest = F.regexp_extract(rest, r"(?s)^[^?#]*", 0)
    raw = F.regexp_extract(rest, r"(?s)^[^/]*", 0)
    host = F.translate(raw, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    base = pages.select(F.col(key), F.coalesce(host, F.lit("")).alias("host"), F.coalesce(F.substr(rest, F.length(raw) + 1), F.lit("")).alias("path"), F.monotonically_increasing_id().alias("_row"))
    labels = F.split("host", r"\.")
    tails = F.transform(F.sequence(F.lit(1), F.size(labels)), lambda i: F.concat_ws(".", F.slice(labels, i, F.size(labels))))
    tails = F.array_distinct(F.concat(tails, F.array(F.lit(""))))  # a rule without a host fits all
    looked = base.select("_row", "path", F.explode(tails).alias("host"))
    known = rules.groupBy("host", "path").agg(F.min_by("verdict", F.when(F.col("verdict") == "block", 0).otherwise(1)).alias("verdict"))
    fits = looked.join(known.withColumnRenamed("path", "prefix"), "host").where(F.expr("startswith(path, prefix)"))
    order = F.struct(F.length("host").alias("h"), F.length("prefix").alias("p"), F.concat("host", "prefix").alias("rule"), "verdict")
    best = fits.groupBy("_row").agg(F.max(order).alias("b"))
    return base.join(best, "_row", "left").select(key, "host", "path", F.col("b.rule").alias("rule"), F.coalesce("b.verdict", F.lit(default)).alias("verdict"))
