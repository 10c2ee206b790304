"""URL rules by expansion and hash prefixes.

A URL has an expression for each pair of a suffix of its host (cut at dots) and a prefix of its path (of each length
that some rule has). Expressions are hashed; short prefixes of the digests are equi-joined with those of the rules, and
full digests then confirm. Of the rules that fit a URL the longest decides. All of it is built-in expressions.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Rules up to this many are broadcast (a few MB); beyond it the join shuffles on the hash prefix.
BROADCAST_RULES = 50_000
PREFIX_HEX = 8

#: Host, path, action.
PAGE_RULES = [
    ("org", "/", "allow"),
    ("example.org", "/es/", "block"),
    ("example.org", "/en/1", "block"),
    ("com", "/fr/", "allow"),
    ("com", "/de/", "block"),
]


def rule_table(spark: SparkSession, rules: list[tuple[str, str, str]]) -> DataFrame:
    """host, path, action rows from a list."""
    return spark.createDataFrame(rules, "host string, path string, action string")


def split_url(url):
    """(host, path) columns. Without "://" or for null both are empty."""
    at = F.instr(url, "://")
    rest = F.when(at > 0, F.substring(url, at + 3, F.length(url))).otherwise(F.lit(""))
    host = F.translate(F.regexp_extract(rest, r"^[^/?#]*", 0), "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    path = F.regexp_extract(rest, r"(?s)^[^/?#]*([^?#]*)", 1)
    return host, path


def filter_urls(pages: DataFrame, rules: DataFrame, default: str = "allow", key: str = "page_id") -> DataFrame:
    """key, host, path, rule, verdict: one row per row of pages, repeated rows too.

    rule is host and path of the longest rule that fits, else null; then the verdict is `default`. A rule fits its
    host and all subdomains if the path starts with the rule's. Of two rules of one length the later in order of host,
    path and action decides. Rules with a null host or path fit nothing.
    """
    rules = rules.where("host is not null and path is not null").distinct()
    lengths = sorted(r[0] for r in rules.select(F.length("path")).distinct().collect())
    text = F.concat("host", F.lit(" "), "path")
    listed = rules.select(
        F.sha2(text, 256).alias("digest"),
        F.substring(F.sha2(text, 256), 1, PREFIX_HEX).alias("short"),
        F.concat("host", "path").alias("rule"),
        "action",
    )
    few = rules.limit(BROADCAST_RULES + 1).count() <= BROADCAST_RULES
    host, path = split_url(F.col("_url"))
    rows = pages.select(F.col(key).alias("_key"), F.coalesce("url", F.lit("")).alias("_url")).select(
        "_key", F.monotonically_increasing_id().alias("_row"), host.alias("host"), path.alias("path")
    )
    labels = F.split("host", r"\.")
    hosts = F.transform(
        F.sequence(F.lit(1), F.size(labels)), lambda i: F.array_join(F.slice(labels, i, F.size(labels)), ".")
    )
    paths = F.array(*[F.when(F.length("path") >= n, F.substring("path", 1, n)) for n in lengths] or [F.lit(None).cast("string")])
    paths = F.filter(paths, lambda p: p.isNotNull())
    # A row without a path prefix still goes on, with an expression that no rule has.
    wide = rows.withColumn("_host", F.explode(hosts)).withColumn("_path", F.explode_outer(paths))
    digest = F.sha2(F.concat("_host", F.lit(" "), "_path"), 256)
    wide = wide.withColumn("_digest", digest).withColumn("short", F.substring("_digest", 1, PREFIX_HEX))
    found = wide.join(F.broadcast(listed) if few else listed, "short", "left")
    hit = F.col("_digest") == F.col("digest")
    best = F.max(F.when(hit, F.struct(F.length("rule").alias("n"), "rule", "action"))).alias("best")
    out = found.groupBy("_row", "_key", "host", "path").agg(best)
    return out.select(
        F.col("_key").alias(key),
        "host",
        "path",
        F.col("best.rule").alias("rule"),
        F.coalesce("best.action", F.lit(default)).alias("verdict"),
    )


ORACLE = r"""
WITH parts AS (
  SELECT page_id, CASE WHEN instr(url, '://') > 0 THEN substring(url, instr(url, '://') + 3) ELSE '' END AS rest
  FROM pages),
split AS (
  SELECT page_id, translate(regexp_extract(rest, '^[^/?#]*'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
         regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) AS path FROM parts),
rules(h, p, a) AS (VALUES ('org', '/', 'allow'), ('example.org', '/es/', 'block'), ('example.org', '/en/1', 'block'),
  ('com', '/fr/', 'allow'), ('com', '/de/', 'block')),
ranked AS (
  SELECT s.*, r.h || r.p AS rule, r.a,
         row_number() OVER (PARTITION BY page_id ORDER BY length(r.h || r.p) DESC NULLS LAST) AS k
  FROM split s LEFT JOIN rules r ON (s.host = r.h OR ends_with(s.host, '.' || r.h)) AND starts_with(s.path, r.p))
SELECT page_id, host, path, rule, coalesce(a, 'allow') AS verdict FROM ranked WHERE k = 1
"""
