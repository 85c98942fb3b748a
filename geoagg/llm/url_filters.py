"""URL rules by hashed host-suffix and path-prefix expressions (native).

A URL's host is cut into its label suffixes and its path into the prefix lengths that
occur among the rules; each expression is hashed, joined to the rules on the first
digits of the digest, confirmed by the full digest, and the longest rule wins. Every
row is judged by itself: only the rules are ever broadcast, and a very common host or
URL is spread like any other rows.

Defined results: a null URL or one without "://" has empty host and path, matches no
rule and gets the default verdict; repeated rows are all returned; an empty table or
an empty rule list gives the default or nothing; extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from geoagg.llm.common import table

PREFIX_DIGITS = 8
#: Rules beyond this many are joined by a shuffle instead of a broadcast.
BROADCAST_RULES = 100_000
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"

#: (verdict, host, path)
RULES = [("allow", "com", "/"), ("block", "example.com", "/en/"), ("allow", "www.example.com", "/en/"), ("block", "net", "/es/"), ("block", "net", "/fr/")]


def host_and_path(url: Column) -> tuple[Column, Column]:
    at = F.instr(url, "://")
    rest = F.when(at > 0, F.substr(url, at + F.lit(3))).otherwise(F.lit(""))
    rest = F.coalesce(rest, F.lit(""))
    host = F.regexp_extract(rest, "^[^/?#]*", 0)
    path = F.regexp_extract(rest, "^[^/?#]*([^?#]*)", 1)
    return F.translate(host, UPPER, LOWER), path


def expressions(host: Column, path: Column, labels: list[int], lengths: list[int]) -> Column:
    """Suffixes of so many labels, each with a path prefix of so many characters."""
    parts = F.split(host, r"\.")
    return F.filter(
        F.flatten(F.array(*[F.array(*[F.when((F.size(parts) >= k) & (F.length(path) >= n), F.concat(F.concat_ws(".", F.slice(parts, -k, k)) if k else F.lit(""), F.substring(path, 1, n))) for n in lengths]) for k in labels])),
        lambda x: x.isNotNull(),
    )


def judge(pages: DataFrame, rules: list[tuple[str, str, str]], key: str = "page_id", url: str = "url", default: str = "allow") -> DataFrame:
    """key, host, path, rule, verdict for every row of pages."""
    spark = pages.sparkSession
    host, path = host_and_path(F.col(url))
    split = pages.select(F.col(key), host.alias("host"), path.alias("path"))
    if not rules:
        return split.select(key, "host", "path", F.lit(None).cast("string").alias("rule"), F.lit(default).alias("verdict"))
    table_ = spark.createDataFrame(rules, "verdict string, r_host string, r_path string").dropDuplicates(["r_host", "r_path"])
    table_ = table_.select("verdict", F.concat("r_host", "r_path").alias("rule")).withColumn("digest", F.sha2("rule", 256)).withColumn("prefix", F.substring("digest", 1, PREFIX_DIGITS))
    labels, lengths = sorted({len(h.split(".")) for _, h, _ in rules}), sorted({len(p) for _, _, p in rules})
    # A row's expressions stay in its task, so the row number needs to hold within one run only,
    # and partial aggregation leaves one row of each before the shuffle.
    rows = split.withColumn("row", F.monotonically_increasing_id())
    tried = rows.select("row", key, "host", "path", F.explode_outer(expressions(F.col("host"), F.col("path"), labels, lengths)).alias("expression"))
    tried = tried.withColumn("full", F.sha2("expression", 256)).withColumn("prefix", F.substring("full", 1, PREFIX_DIGITS))
    side = F.broadcast(table_) if len(rules) <= BROADCAST_RULES else table_
    hits = tried.join(side, "prefix", "left")
    real = F.col("full") == F.col("digest")
    best = hits.groupBy("row", key, "host", "path").agg(F.max(F.when(real, F.struct(F.length("rule").alias("n"), "rule", "verdict"))).alias("best"))
    return best.select(key, "host", "path", F.col("best.rule").alias("rule"), F.coalesce("best.verdict", F.lit(default)).alias("verdict"))


def op5_url_filters(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judge(table(spark, sf_dir, "pages"), RULES)


ORACLE = r"""
WITH r(verdict, h, p) AS (VALUES ('allow','com','/'), ('block','example.com','/en/'), ('allow','www.example.com','/en/'), ('block','net','/es/'), ('block','net','/fr/')),
u AS (
  SELECT page_id, CASE WHEN strpos(url, '://') > 0 THEN substr(url, strpos(url, '://') + 3) ELSE '' END AS rest FROM pages
), s AS (
  SELECT page_id, translate(regexp_extract(rest, '^[^/?#]*', 0), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
         regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) AS path FROM u
), b AS (
  SELECT host, path, arg_max(h || p, length(h || p)) AS rule, arg_max(verdict, length(h || p)) AS verdict
  FROM (SELECT DISTINCT host, path FROM s) JOIN r ON (host = h OR ends_with(host, '.' || h)) AND starts_with(path, p) GROUP BY host, path
)
SELECT s.page_id, s.host, s.path, b.rule, coalesce(b.verdict, 'allow') AS verdict FROM s LEFT JOIN b ON s.host = b.host AND s.path = b.path
"""
