"""The registered queries of this subpackage and their SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from pyspark.sql import functions as F

from . import annsearch, decontam, mixing, neardup, pii, quality, secrets, toxicity, urlfilter, warc


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.classify(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "labels"))


def op2_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.classify(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "labels"))


def op3_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neardup.groups(_table(spark, sf_dir, "documents"), neardup.Params(words=3, percent=85))


#: The rules that op5 is asked to judge by.
RULES = [
    urlfilter.Rule("allow", "org", "/"),
    urlfilter.Rule("block", "example.org", "/es/"),
    urlfilter.Rule("block", "example.org", "/en/1"),
    urlfilter.Rule("allow", "com", "/fr/"),
    urlfilter.Rule("block", "com", "/de/"),
]


def op5_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return urlfilter.judge(_table(spark, sf_dir, "pages"), RULES)


def op4_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets.scan(_table(spark, sf_dir, "documents"))


def op7_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.replace(_table(spark, sf_dir, "documents").select("doc_id", "text"))


def op6_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontam.hits(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "benchmark"))


def op8_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.archive_and_index(_table(spark, sf_dir, "pages"))


def op9_nearest(spark: SparkSession, sf_dir: str) -> DataFrame:
    return annsearch.search(_table(spark, sf_dir, "embeddings"), F.pmod("id", F.lit(50)) == 0)


def op10_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(_table(spark, sf_dir, "documents")).select("doc_id", "lang", "source", mixing.domain_of(F.col("source")).alias("domain"), "mix_epoch")


QUERIES = {"op1_quality": op1_quality, "op2_toxicity": op2_toxicity, "op3_near_duplicates": op3_near_duplicates, "op4_secrets": op4_secrets, "op5_url_filter": op5_url_filter, "op6_decontamination": op6_decontamination, "op7_pii": op7_pii, "op8_warc": op8_warc, "op9_nearest": op9_nearest, "op10_mixing": op10_mixing}

_OP3 = r"""
WITH RECURSIVE words AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w
  FROM documents
), sets AS (
  SELECT doc_id, CASE WHEN len(w) = 0 THEN []
    WHEN len(w) < 3 THEN [array_to_string(w, ' ')]
    ELSE list_distinct(list_transform(range(1, len(w) - 1), lambda i: w[i] || ' ' || w[i + 1] || ' ' || w[i + 2])) END AS s
  FROM words
), sized AS (SELECT doc_id, s, len(s) AS n FROM sets),
grams AS (SELECT doc_id, n, unnest(s) AS g FROM sized),
common AS (
  SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS c, any_value(a.n) AS na, any_value(b.n) AS nb
  FROM grams a JOIN grams b ON a.g = b.g AND a.doc_id <> b.doc_id
  WHERE least(a.n, b.n) * 100 >= greatest(a.n, b.n) * 85
  GROUP BY 1, 2
), links AS (SELECT a, b FROM common WHERE 100 * c >= 85 * (na + nb - c)),
reach AS (
  SELECT doc_id AS a, doc_id AS b FROM sized
  UNION
  SELECT r.a, l.b FROM reach r JOIN links l ON r.b = l.a
), roots AS (SELECT a, min(b) AS r FROM reach GROUP BY 1)
SELECT doc_id, CAST(n AS BIGINT) AS n_shingles, r AS component_id, doc_id = r AS kept FROM sized JOIN roots ON a = doc_id
"""

_OP5 = r"""
WITH cut AS (
  SELECT page_id, CASE WHEN instr(url, '://') > 0 THEN regexp_extract(substr(url, instr(url, '://') + 3), '^[^?#]*') ELSE '' END AS rest FROM pages
), parts AS (
  SELECT page_id, translate(regexp_extract(rest, '^[^/]*'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host, substr(rest, length(regexp_extract(rest, '^[^/]*')) + 1) AS path FROM cut
), rules(v, h, p) AS (VALUES ('allow', 'org', '/'), ('block', 'example.org', '/es/'), ('block', 'example.org', '/en/1'), ('allow', 'com', '/fr/'), ('block', 'com', '/de/')),
fits AS (
  SELECT a.*, r.v, r.h || r.p AS rule, row_number() OVER (PARTITION BY page_id ORDER BY length(r.h) DESC, length(r.p) DESC) AS k
  FROM parts a LEFT JOIN rules r ON (a.host = r.h OR ends_with(a.host, '.' || r.h)) AND starts_with(a.path, r.p)
)
SELECT page_id, host, path, rule, coalesce(v, 'allow') AS verdict FROM fits WHERE k = 1
"""


#: Fixed value: the digits of base 32 (RFC 4648).
BASE32 = "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"

_OP8 = f"""
WITH base AS (
  SELECT page_id, CASE WHEN instr(url, '://') > 0 AND length(url) > instr(url, '://') + 2 THEN substr(url, instr(url, '://') + 3) ELSE coalesce(url, '') END AS rest,
    sha1(coalesce(html, '')) AS hex, CAST(octet_length(encode(coalesce(html, ''))) AS BIGINT) AS payload_bytes FROM pages
), cut AS (SELECT *, regexp_extract(rest, '^[^/?#]*') AS raw, max(page_id) OVER (PARTITION BY hex) AS top FROM base),
tail AS (SELECT *, regexp_extract(substr(rest, length(raw) + 1), '^/?([^#]*)', 1) AS path, regexp_replace(lower(split_part(regexp_replace(raw, '^.*@', ''), ':', 1)), '^www[0-9]*[.]', '') AS host FROM cut),
keyed AS (
  SELECT *, CASE WHEN rest = '' THEN '' ELSE array_to_string(list_reverse(string_split(host, '.')), ',') || ')/' || lower(path) END AS url_key,
    strftime(make_timestamp(((page_id % {warc.CYCLE}) + {warc.CYCLE}) % {warc.CYCLE} * 1000000), '%Y-%m-%dT%H:%M:%SZ') AS captured_at FROM tail
)
SELECT page_id, payload_bytes,
  array_to_string(list_transform(range(0, 32), lambda i: substr('{BASE32}', CAST((CAST('0x' || substr(hex, CAST(i // 4 * 5 + 1 AS INTEGER), 5) AS BIGINT) >> CAST(15 - i % 4 * 5 AS INTEGER)) & 31 AS INTEGER) + 1, 1)), '') AS payload_digest,
  CASE WHEN page_id < top THEN 'revisit' ELSE 'response' END AS record_type, CASE WHEN page_id < top THEN top END AS refers_to,
  url_key, captured_at, row_number() OVER (ORDER BY url_key, captured_at, page_id) - 1 AS position
FROM keyed
"""


def _share_sql(level: int) -> str:
    """One level of the budget tree: fair shares by weight, none above its capacity."""
    keys = mixing.LEVELS[: level + 1]
    own, parent, name = ", ".join(keys), ", ".join(keys[:-1]), keys[-1]
    weights = mixing.Params().weights[name]
    weight = "CASE " + " ".join(f"WHEN {name} = '{k}' THEN {w}" for k, w in weights.items()) + " ELSE 1 END" if weights else "1"
    by = f"PARTITION BY {parent}" if parent else ""
    budget = f"p.budget FROM kids{level} k JOIN share{level - 1} p USING ({parent})" if parent else f"CAST(sum(supply) OVER () * {mixing.Params().percent} // 100 AS BIGINT) AS budget FROM kids{level} k"
    return f"""kids{level} AS (
  SELECT {own}, CAST(sum(supply) AS BIGINT) AS supply, CAST(sum(supply) * {mixing.Params().epochs} AS BIGINT) AS cap, {weight} AS w FROM supply GROUP BY {own}
), asked{level} AS (SELECT k.*, {budget}),
ranked{level} AS (
  SELECT *, coalesce(sum(cap) OVER ({by} ORDER BY cap / w, {name} ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS before,
    sum(w) OVER ({by} ORDER BY cap / w, {name} ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS w_rest FROM asked{level}
), marked{level} AS (SELECT *, cap * w_rest <= w * (budget - before) AS is_full FROM ranked{level}),
share{level} AS (
  SELECT {own}, CAST(CASE WHEN is_full THEN cap ELSE w * (budget - c_full) // w_left END AS BIGINT) AS budget FROM (
    SELECT *, coalesce(sum(cap) FILTER (is_full) OVER ({by}), 0) AS c_full, sum(w) FILTER (NOT is_full) OVER ({by}) AS w_left FROM marked{level})
)"""


_OP10 = f"""
WITH base AS (
  SELECT doc_id, coalesce(lang, '(none)') AS lang, coalesce(source, '(none)') AS source, len(regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+')) AS tokens,
    CASE WHEN regexp_matches(source, '[0-9]$') THEN 'd' || (CAST(regexp_extract(source, '[0-9]{{1,9}}$') AS BIGINT) % 3) ELSE '(none)' END AS domain
  FROM documents
), supply AS (SELECT domain, lang, source, sum(tokens) AS supply FROM base GROUP BY ALL),
{", ".join(_share_sql(i) for i in range(3))},
leaf AS (
  SELECT s.*, b.budget, CAST(CASE WHEN s.supply > 0 THEN b.budget // s.supply ELSE 0 END AS BIGINT) AS whole FROM supply s JOIN share2 b USING (domain, lang, source)
), ordered AS (
  SELECT b.*, whole, budget - whole * supply AS rest,
    sum(tokens) OVER (PARTITION BY domain, lang, source ORDER BY md5('{mixing.Params().seed}:' || whole || ':' || doc_id) RANGE UNBOUNDED PRECEDING) AS upto
  FROM base b JOIN leaf USING (domain, lang, source)
), timed AS (SELECT *, whole + CASE WHEN whole < {mixing.Params().epochs} AND upto <= rest THEN 1 ELSE 0 END AS times FROM ordered)
SELECT doc_id, lang, source, domain, CAST(e AS INTEGER) AS mix_epoch FROM (SELECT *, unnest(range(times)) AS e FROM timed WHERE times > 0)
"""

ORACLES: dict[str, str] = {"op3_near_duplicates": _OP3, "op5_url_filter": _OP5, "op8_warc": _OP8, "op10_mixing": _OP10}


def queries() -> dict:
    return dict(QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(ORACLES)
