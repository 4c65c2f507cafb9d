"""URL rules by expansion and hashed lookup (JVM side only).

Every URL is split into host and path.  A rule is a host suffix plus a path prefix.  Each URL expands into the
(host suffix, path prefix) expressions that some rule could equal: suffixes on label borders and path
prefixes, of those lengths only that occur among the rules.  Expressions and rules meet on the first four bytes of
their SHA-256; full digests then confirm the pair.  Of the confirmed rules the longest wins; on equal length the
one with the longer host, then a block before an allow.

Defined cases: null url, or one without `://` -> host '' and path '', no rule, default verdict.  Empty rule table ->
default verdict everywhere.  Repeated rows and repeated page ids keep their own rows; very long
URLs are judged whole; other columns stay, but for host, path, rule and verdict, which are replaced.  Rules with a null or
empty host are ignored; a null path counts as ''.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import fits_broadcast, table

RULES = (
    ("allow", "org", "/"),
    ("block", "example.org", "/es/"),
    ("block", "example.org", "/en/1"),
    ("allow", "com", "/fr/"),
    ("block", "com", "/de/"),
)
#: A rule table up to this many rows is sent to every executor; above it the equi-join shuffles.
MOST_BROADCAST_RULES = 200_000


def host_of(url: Column) -> Column:
    after = F.regexp_extract(url, r"(?s)^.*?://([^/?#]*)", 1)
    return F.coalesce(F.translate(after, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"), F.lit(""))


def path_of(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(url, r"(?s)^.*?://[^/?#]*([^?#]*)", 1), F.lit(""))


def rule_table(spark: SparkSession, rules=RULES) -> DataFrame:
    return spark.createDataFrame(list(rules), "verdict string, rule_host string, rule_path string")


def _keyed(df: DataFrame, host: Column, path: Column) -> DataFrame:
    # A line feed cannot occur in a host, so host and path stay apart inside the digest.
    digest = F.sha2(F.concat(host, F.lit("\n"), path), 256)
    return df.withColumn("_digest", digest).withColumn("_short", F.substring("_digest", 1, 8))


def judge(pages: DataFrame, rules: DataFrame, url: str = "url", default: str = "allow",
          most_broadcast: int = MOST_BROADCAST_RULES) -> DataFrame:
    """All columns of `pages` plus host, path, rule, verdict."""
    rules = (rules.where(F.coalesce(F.col("rule_host"), F.lit("")) != "")
             .select("verdict", "rule_host", F.coalesce("rule_path", F.lit("")).alias("rule_path")).distinct())
    small = fits_broadcast(rules, most_broadcast)
    # One number for each distinct length of rule paths, and of rule hosts in labels: bounded by the longest rule.
    lengths = [r[0] for r in rules.select(F.length("rule_path")).distinct().collect()]
    depths = [r[0] for r in rules.select(F.size(F.split("rule_host", r"\.", -1))).distinct().collect()]
    keyed = _keyed(rules, F.col("rule_host"), F.col("rule_path")).select(
        "_short", "_digest", F.struct(
            (F.length("rule_host") + F.length("rule_path")).alias("size"), F.length("rule_host").alias("host_size"),
            (F.col("verdict") == "block").alias("blocks"), "verdict",
            F.concat("rule_host", "rule_path").alias("rule")).alias("_found"))
    clash = [c for c in pages.columns if c in ("host", "path", "rule", "verdict") and c != url]
    head = "_head"
    while head in pages.columns:
        head += "_"
    # No rule looks further into a path than the longest rule path, so URLs share few lookup keys.
    own = (pages.drop(*clash).withColumns({"host": host_of(F.col(url)), "path": path_of(F.col(url))})
           .withColumn(head, F.substring("path", 1, max(lengths, default=0))))
    labels = F.size(F.split("host", r"\.", -1))
    # Suffixes of as many labels as some rule host has, so a host of very many labels costs no more than others.
    suffixes = F.array_compact(F.array(*[F.when(labels >= n, F.substring_index("host", ".", -n)) for n in sorted(depths)])) if depths else F.array().cast("array<string>")
    wanted = F.array(*[F.lit(n) for n in sorted(lengths)]) if lengths else F.array().cast("array<int>")
    prefixes = F.transform(F.filter(wanted, lambda n: n <= F.length(head)),
                           lambda n: F.substring(F.col(head), F.lit(1), n))
    expanded = (own.where(F.col("host") != "").select("host", head).distinct()
                .select("host", head, F.explode(suffixes).alias("_s"), prefixes.alias("_prefixes"))
                .select("host", head, "_s", F.explode("_prefixes").alias("_p")))
    expanded = _keyed(expanded, F.col("_s"), F.col("_p")).select("host", head, "_short", "_digest")
    side = keyed.withColumnRenamed("_digest", "_full")
    best = (expanded.join(F.broadcast(side) if small else side, "_short").where(F.col("_digest") == F.col("_full"))
            .groupBy("host", head).agg(F.max("_found").alias("_won")))
    return (own.join(best, ["host", head], "left").withColumn("rule", F.col("_won.rule"))
            .withColumn("verdict", F.coalesce(F.col("_won.verdict"), F.lit(default))).drop("_won", head))


def op4_url_filters(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = table(spark, sf_dir, "pages").select("page_id", "url")
    return judge(pages, rule_table(spark)).select("page_id", "host", "path", "rule", "verdict")


ORACLE = """
WITH u AS (
  SELECT page_id, CASE WHEN strpos(url, '://') > 0 THEN substr(url, strpos(url, '://') + 3) ELSE '' END AS rest FROM pages),
h AS (SELECT page_id,
  translate(regexp_extract(rest, '^[^/?#]*'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
  regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) AS path FROM u),
r(verdict, rh, rp) AS (VALUES ('allow','org','/'), ('block','example.org','/es/'), ('block','example.org','/en/1'),
  ('allow','com','/fr/'), ('block','com','/de/')),
m AS (SELECT h.page_id, h.host, h.path, r.rh || r.rp AS rule, r.verdict,
  row_number() OVER (PARTITION BY h.page_id ORDER BY length(r.rh || r.rp) DESC NULLS LAST) AS n
  FROM h LEFT JOIN r ON (h.host = r.rh OR ends_with(h.host, '.' || r.rh)) AND starts_with(h.path, r.rp))
SELECT page_id, coalesce(host, '') AS host, coalesce(path, '') AS path, rule, coalesce(verdict, 'allow') AS verdict
FROM m WHERE n = 1
"""
