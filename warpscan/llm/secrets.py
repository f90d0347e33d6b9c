"""Operator 4: secret scans with a random forest that removes false positives.

Candidates are private key blocks, web tokens of three parts, long runs of key characters with a digit, and, with or without one, long
runs with a known prefix and runs (shorter ones too, and passwords with signs) that a keyword assigns.  Each gets
features of its own form (length, character transitions, distinct characters, shares of digits and
capitals, dictionary coverage) and of its surroundings (a path, keywords, assignment, quotes).
A random forest, grown in numpy from labelled findings (bounded: given ones, or the seeded
ones below), gives the share of trees that call it a secret.  The forest runs as a
native CASE expression over each text's matches: no Python on the executors, no shuffle, no
explosion of texts.

Edges: null and empty texts have no findings; a null text stays null when redacted; very long texts are
scanned whole; repeated rows give the same findings; an empty table gives no rows.
"""

from __future__ import annotations

import json
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import learn, spans
from .scratch import Shield

MASK = "[SECRET]"

#: Published prefixes of access keys.
PREFIXES = ["AKIA", "ASIA", "AIza", "eyJ", "ghp_", "gho_", "ghs_", "glpat-", "sk-", "sk_live_", "rk_live_", "xoxb-", "xoxp-", "SG_"]
KEYWORDS = ["token", "secret", "passw", "pwd", "api_key", "apikey", "api-key", "access_key", "auth", "bearer", "credential", "private_key", "client_key", "signing"]

_NAMED = rf"(?i:{'|'.join(KEYWORDS)})[A-Za-z_]{{0,16}}[\"'`]?\s{{0,3}}"
_ASSIGNED = rf"(?<=[=:]\s{{0,3}}[\"'`]?)(?<={_NAMED}[=:]\s{{0,3}}[\"'`]?)"
#: In this order: private key blocks; web tokens; runs of at least 16 key characters, a digit among the first 64, not preceded by one;
#: as many with a known prefix; at least 6 that a keyword assigns, and 8 with a letter, a digit and a sign
#: (short looks around come first, as the long one is dear).
CANDIDATE = "|".join([
    r"-----BEGIN [A-Z ]{0,40}PRIVATE KEY-----[A-Za-z0-9+/=,:\s-]{16,16384}?-----END [A-Z ]{0,40}PRIVATE KEY-----",
    r"(?<![A-Za-z0-9_.-])eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}",
    r"(?<![A-Za-z0-9_+/=-])(?=[A-Za-z_+/=-]{0,63}[0-9])[A-Za-z0-9_+/=-]{16,}",
    rf"(?<![A-Za-z0-9_+/-])(?=(?:{'|'.join(PREFIXES)}))[A-Za-z0-9_+/=-]{{16,}}",
    rf"(?<=[=:\s\"'`])(?=[A-Za-z0-9_+/=!@#$%^&*?~-]{{6}}){_ASSIGNED}(?:(?=[A-Za-z0-9!@#$%^&*?~_-]{{8,64}}(?:[\s\"'`,;.]|$))(?=[^\s]{{0,63}}[0-9])(?=[^\s]{{0,63}}[A-Za-z])[A-Za-z0-9_-]+[!@#$%^&*?~][A-Za-z0-9!@#$%^&*?~_-]+|[A-Za-z0-9_+/=-]{{6,}})",
])
QUICK = rf"[A-Za-z0-9_+/=-]{{16}}|(?=[=:])(?<={_NAMED})[=:]"
PLAIN = ["sha1", "sha256", "md5", "commit", "checksum", "digest", "etag", "uuid", "guid", "revision", "version", "example", "order", "invoice", "isbn", "serial", "phone", "call", "page", "line", "image", "file"]
DICTIONARY = ["about", "account", "admin", "after", "archive", "article", "asset", "backup", "bundle", "build", "cache", "chapter", "client", "config", "content", "copy", "data", "default", "demo", "document", "download", "draft", "error", "event", "example", "export", "feature", "final", "font", "footer", "forum", "header", "help", "home", "icon", "image", "import", "index", "info", "item", "label", "layout", "letter", "library", "list", "local", "login", "media", "message", "model", "module", "month", "name", "network", "news", "number", "option", "order", "package", "page", "part", "photo", "picture", "place", "plugin", "post", "print", "product", "profile", "project", "public", "query", "read", "record", "release", "report", "request", "result", "sample", "screen", "script", "search", "section", "server", "service", "session", "setting", "source", "static", "status", "story", "style", "summer", "system", "table", "template", "test", "theme", "thread", "time", "title", "topic", "update", "upload", "user", "value", "version", "video", "view", "week", "winter", "world", "year", "your", "placeholder", "changeme", "xxxx"]

FEATURES = ["length", "changes", "distinct", "digits", "capitals", "hex", "covered", "vowels", "path", "keyword", "plain", "assigned", "quoted", "prefix", "runs"]


def features(m: Column) -> Column:
    """A struct of doubles from a struct with found, before and after."""
    s, low = m["found"], F.lower(m["found"])
    n = F.greatest(F.length(s), F.lit(1)).cast("double")
    near, after = F.lower(m["before"]), m["after"]
    kinds = F.regexp_replace(F.regexp_replace(F.regexp_replace(s, "[a-z]", "a"), "[A-Z]", "B"), "[0-9]", "1")

    def share(text: Column, pattern: str) -> Column:
        return (n - F.length(F.regexp_replace(text, pattern, ""))) / n

    def flag(c: Column) -> Column:
        return F.coalesce(c, F.lit(False)).cast("double")

    values = [
        n,
        (F.length(F.regexp_replace(kinds, r"(.)\1*", "$1")) - 1) / n,
        F.size(F.array_distinct(F.split(s, ""))) / F.least(n, F.lit(32.0)),
        share(s, "[0-9]"),
        share(s, "[A-Z]"),
        flag(low.rlike("^[0-9a-f]+$")),
        share(low, "|".join(DICTIONARY)),
        share(low, "[aeiou][^aeiou0-9]|[^aeiou0-9][aeiou]"),
        flag(s.rlike("/.*/|^/") | near.rlike(r"[/.\\]$") | near.rlike(r"https?:\S*$") | after.rlike(r"^\.[a-z]{2,4}\b|^[/@]")),
        flag(near.rlike("|".join(KEYWORDS))),
        flag(near.rlike("(?:" + "|".join(PLAIN) + r")\S?\s*\S{0,8}\s*$")),
        flag(near.rlike(r"[=:]\s*[\"'`]?$")),
        flag(near.rlike(r"[\"'`]$") & after.rlike(r"^[\"'`]")),
        flag(s.rlike("^(?:" + "|".join(PREFIXES) + ")")),
        share(s, r"(.)\1{2,}"),
    ]
    return F.struct(*[v.cast("double").alias(k) for v, k in zip(values, FEATURES, strict=True)])


# ---- labelled findings -------------------------------------------------------------------------


def seeded_findings(count: int = 1600, seed: int = 23) -> list[dict]:
    """Labelled findings made by rule: keys in configuration and prose against what scanners mistake for keys."""
    rng = np.random.default_rng(seed)
    alpha, hexa, b64 = "abcdefghijklmnopqrstuvwxyz", "0123456789abcdef", "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789"

    def pick(options):
        return options[int(rng.integers(len(options)))]

    def chars(pool, n):
        return "".join(pool[i] for i in rng.integers(0, len(pool), n))

    def prose(k):
        return " ".join(chars(alpha, int(rng.integers(2, 9))) for _ in range(k))

    out = []
    for i in range(count):
        upper = rng.random() < 0.1
        if i % 2:
            kind = int(rng.integers(5))
            secret = [lambda: chars(hexa, pick([32, 40, 40, 48, 64])), lambda: chars(b64, pick([24, 32, 40, 43])), lambda: pick(["AKIA", "ASIA"]) + chars(b64[:26] + "234567", 16) if rng.random() < 0.4 else pick(PREFIXES) + chars(b64, pick([16, 20, 36])), lambda: chars(b64 + "_-", pick([20, 28, 36])), lambda: chars(b64 + "+/", 38) + "=="][kind]()
            word = pick(["token", "secret", "api_key", "password", "auth_token", "access_key", "client_secret", "bearer", "private_key", "credential"])
            before = prose(3) + " " + pick([f'{word} = "', f"{word}: ", f"{word}='", f'"{word}": "', f"{word}=", f"{word} "])
            if kind == 2 and rng.random() < 0.4:
                before = prose(4) + " "
            after = ('"' if before.endswith('"') else "'" if before.endswith("'") else "") + " " + prose(3)
        else:
            kind = int(rng.integers(9))
            secret, before = [
                lambda: (chars("0123456789", pick([16, 16, 18, 20])), prose(4) + " "),
                lambda: ("-".join(pick(DICTIONARY) for _ in range(4)) + "-" + chars("0123456789", 2), prose(2) + " "),
                lambda: (chars(hexa, pick([32, 40, 64])), prose(2) + " " + pick(["sha1", "md5", "commit", "sha256", "checksum", "etag"]) + pick([" ", ": ", "="])),
                lambda: ("-".join(chars(hexa, n) for n in (8, 4, 4, 4, 12)), prose(2) + " " + pick(["uuid ", "id ", "guid: ", ""])),
                lambda: ("/".join(pick(DICTIONARY) for _ in range(3)) + "/" + chars("0123456789", 4), prose(2) + " https://example.com"),
                lambda: ("_".join(pick(DICTIONARY) for _ in range(3)) + chars("0123456789", 3), prose(3) + " " + pick(['token = "', "password: ", ""])),
                lambda: ("x" * int(rng.integers(15, 30)) + "1", prose(2) + ' api_key = "'),
                lambda: (pick(DICTIONARY) + chars("0123456789", 8) + pick(DICTIONARY) + "_" + pick(DICTIONARY), prose(2) + " /static/"),
                lambda: (prose(2).replace(" ", "") + pick(["2", "3", "10"]) + prose(2).replace(" ", ""), prose(4) + " "),
            ][kind]()
            after = ('"' if before.endswith('"') else "") + pick([" ", ".", ".html ", " ", "/", " "]) + prose(3)
        if upper:
            secret, before, after = secret.upper(), before.upper(), after.upper()
        out.append({"found": secret, "before": before[-48:], "after": after[:16], "label": i % 2})
    # keys without a digit and short ones, against the words that follow the same keywords
    letters = b64[:52]
    for i in range(count // 2):
        word = pick(["token", "secret", "api_key", "password", "auth_token", "access_key", "client_secret", "pwd", "private_key", "credential"])
        before = prose(3) + " " + pick([f'{word} = "', f"{word}: ", f"{word}='", f'"{word}": "', f"{word}="])
        if i % 2:
            kind = int(rng.integers(3))
            secret = [lambda: pick(["AKIA", "ASIA"]) + chars(b64[:26], 16) if rng.random() < 0.5 else pick(PREFIXES) + chars(letters, pick([16, 20, 36])), lambda: chars(letters, int(rng.integers(16, 41))), lambda: chars(b64, int(rng.integers(8, 16)))][kind]()
            if kind == 0 and rng.random() < 0.5:
                before = prose(4) + " "
        else:
            secret = [
                lambda: chars(alpha, int(rng.integers(6, 13))),
                lambda: chars(alpha, int(rng.integers(6, 13))).capitalize(),
                lambda: pick([w for w in DICTIONARY if len(w) > 5]),
                lambda: pick("_-/").join(pick(DICTIONARY) for _ in range(int(rng.integers(2, 5)))),
                lambda: "sk-" + "-".join(pick(DICTIONARY) for _ in range(3)),
                lambda: pick(["x", "-", "=", "_"]) * int(rng.integers(6, 24)),
            ][int(rng.integers(6))]()
            if rng.random() < 0.3:
                before = prose(3) + " " + pick(["Author: ", "authority: ", "the secret: ", "tokens: "])
        after = ('"' if before.endswith('"') else "'" if before.endswith("'") else "") + " " + prose(3)
        out.append({"found": secret, "before": before[-48:], "after": after[:16], "label": i % 2})
    # private key blocks, web tokens and passwords with signs, against what else has signs after a keyword
    for i in range(count // 4):
        word = pick(["token", "secret", "password", "auth_token", "pwd", "credential"])
        before = prose(3) + " " + pick([f'{word} = "', f"{word}: ", f"{word}='", f"{word}="])
        if i % 2:
            kind = int(rng.integers(3))
            if kind == 0:
                label = pick(["RSA ", "EC ", "", "OPENSSH "])
                body = "\n".join(chars(b64 + "+/", 64) for _ in range(int(rng.integers(3, 12))))
                secret, before = f"-----BEGIN {label}PRIVATE KEY-----\n{body}\n-----END {label}PRIVATE KEY-----", prose(3) + " "
            elif kind == 1:
                secret = ".".join(["eyJ" + chars(b64, 17), chars(b64 + "_-", int(rng.integers(20, 60))), chars(b64 + "_-", 43)])
                before = before if rng.random() < 0.5 else prose(4) + " "
            else:
                letters_ = list(chars(b64, int(rng.integers(7, 15))))
                for _ in range(int(rng.integers(1, 4))):
                    letters_.insert(int(rng.integers(1, len(letters_))), pick(list("!@#$%^&*?~")))
                secret = "".join(letters_) + pick(list("0123456789"))
        else:
            secret = [lambda: f"{chars(alpha, 6)}@{chars(alpha, 5)}{pick(list('0123456789'))}", lambda: "item#" + chars("0123456789", 4), lambda: pick(DICTIONARY) + "&" + pick(DICTIONARY) + "1", lambda: f"50%off{pick(list('0123456789'))}"][int(rng.integers(4))]()
        after = ('"' if before.endswith('"') else "'" if before.endswith("'") else "") + " " + prose(3)
        out.append({"found": secret, "before": before[-48:], "after": after[:16], "label": i % 2})
    return out


# ---- forest ------------------------------------------------------------------------------------


@dataclass(frozen=True)
class Params:
    trees: int = 15
    depth: int = 6
    least: int = 4
    threshold: float = 0.5
    seed: int = 29


def grow(x: np.ndarray, y: np.ndarray, rng, depth: int, least: int):
    """One tree: a share of label 1, or (feature, limit, tree at most limit, tree above)."""
    share = float(y.mean())
    if depth == 0 or len(y) < 2 * least or share in (0.0, 1.0):
        return share
    best = None
    for f in rng.choice(x.shape[1], max(2, int(x.shape[1] ** 0.5)), replace=False):
        order = np.argsort(x[:, f], kind="stable")
        v, hit = x[order, f], np.cumsum(y[order])
        k = np.flatnonzero(v[1:] > v[:-1]) + 1
        k = k[(k >= least) & (k <= len(y) - least)]
        if not len(k):
            continue
        left, right = hit[k - 1], hit[-1] - hit[k - 1]
        impure = left * (1 - left / k) + right * (1 - right / (len(y) - k))
        j = int(np.argmin(impure))
        if best is None or impure[j] < best[0]:
            best = (impure[j], int(f), float((v[k[j]] + v[k[j] - 1]) / 2))
    if best is None:
        return share
    side = x[:, best[1]] <= best[2]
    return best[1], best[2], grow(x[side], y[side], rng, depth - 1, least), grow(x[~side], y[~side], rng, depth - 1, least)


def fit(spark: SparkSession, findings: list[dict] | None = None, p: Params = Params()) -> list:
    """Trees from labelled findings; their features come from the same native expressions as at scoring."""
    findings = findings or seeded_findings()
    schema = "array<struct<found:string,before:string,after:string,label:int>>"
    rows = spark.range(1).select(F.explode(F.from_json(F.lit(json.dumps(findings)), schema)).alias("m"))
    got = rows.select(features(F.col("m")).alias("f"), F.col("m.label").alias("y")).select("f.*", "y").collect()
    x, y = np.array([r[:-1] for r in got], float), np.array([r[-1] for r in got], float)
    rng = np.random.default_rng(p.seed)
    trees = []
    for _ in range(p.trees):
        at = rng.integers(0, len(y), len(y))
        trees.append(grow(x[at], y[at], rng, p.depth, p.least))
    learn.release()
    return trees


def vote(trees: list, f: Column) -> Column:
    """The mean of the trees' shares, as one native expression over a struct of features."""

    def one(t) -> Column:
        return F.lit(t) if isinstance(t, float) else F.when(f[FEATURES[t[0]]] <= t[1], one(t[2])).otherwise(one(t[3]))

    total = one(trees[0])
    for t in trees[1:]:
        total = total + one(t)
    return total / F.lit(float(len(trees)))


def scored(docs: DataFrame, trees: list) -> DataFrame:
    """Adds _hits: for each candidate of a text its place, form, features and score."""
    df = spans.with_matches(docs, CANDIDATE, QUICK)
    df = df.withColumn("_hits", F.transform(spans.around(48, 16), lambda m: m.withField("features", features(m))))
    return df.withColumn("_hits", F.transform("_hits", lambda m: m.withField("score", vote(trees, m["features"]))))


def scan(docs: DataFrame, findings: list[dict] | None = None, p: Params = Params()) -> DataFrame:
    """doc_id, at (characters before it), length, score of each confirmed secret."""
    df = scored(docs.select("doc_id", "text"), fit(docs.sparkSession, findings, p))
    hit = F.explode(F.filter("_hits", lambda m: m["score"] >= p.threshold)).alias("m")
    return df.select("doc_id", hit).select("doc_id", F.col("m.at").alias("at"), F.length("m.found").alias("length"), F.round("m.score", 6).alias("score"))


def redact(docs: DataFrame, findings: list[dict] | None = None, p: Params = Params()) -> DataFrame:
    """The documents with confirmed secrets masked; n_chars, where there is one, is counted again for changed texts."""
    shield = Shield(docs, "doc_id", "text", "n_chars")
    df = scored(shield.inside, fit(docs.sparkSession, findings, p))
    masked = F.transform("_hits", lambda m: F.when(m["score"] >= p.threshold, F.lit(MASK)).otherwise(m["found"]))
    changed = F.exists("_hits", lambda m: m["score"] >= p.threshold)
    return shield.restore(spans.rewritten(df, changed, spans.joined(masked)))
