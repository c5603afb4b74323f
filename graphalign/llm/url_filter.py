"""URL filter: host-suffix and path-prefix expressions, looked up by short hash prefixes.

Each URL is expanded into the expressions that a rule could have; their SHA-256 prefixes of 32
bits meet the rules' in an equi-join, the full digests then confirm, and the longest rule wins.
Only Column expressions run.

Edge cases: a null URL, or one without "://", has an empty host and path, fits no rule and is
allowed; rows are kept as often as they come; rules that are equal but for the verdict resolve
to block; extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import ascii_lower, table

#: The rules (verdict, host, path).
RULES = (("block", "net", "/"), ("allow", "example.net", "/en/"), ("block", "example.com", "/de/"), ("allow", "org", "/fr/"))
PREFIX = 8  # hex digits of the short hash
URL = r"(?s)^.*?://([^/?#]*)([^?#]*)"


def rule_frame(spark: SparkSession, rules=RULES) -> DataFrame:
    return spark.createDataFrame([tuple(r) for r in rules], "verdict string, host string, path string")


def url_parts(url: Column) -> tuple[Column, Column]:
    """Host (A-Z lower-cased) and path of a URL; both empty where there is no "://"."""
    part = lambda i: F.coalesce(F.regexp_extract(url, URL, i), F.lit(""))
    return ascii_lower(part(1)), part(2)


def expressions(host: Column, path: Column, labels: Column, lengths: Column) -> Column:
    """All host suffixes of up to so many labels, each with the path's prefixes of the given lengths.

    No rule is missed: a rule has one of these numbers of labels and one of these lengths.
    """
    parts = F.split(host, r"\.")
    sizes = F.filter(F.sequence(F.lit(1), F.greatest(F.lit(1), F.least(labels, F.size(parts)))), lambda k: F.length(host) > 0)
    suffixes = F.transform(sizes, lambda k: F.array_join(F.slice(parts, F.size(parts) - k + 1, k), "."))
    prefixes = F.transform(F.filter(lengths, lambda n: n <= F.length(path)), lambda n: path.substr(F.lit(1), n))
    return F.flatten(F.transform(suffixes, lambda s: F.transform(prefixes, lambda p: F.concat(s, F.lit(" "), p))))


def judge(pages: DataFrame, rules: DataFrame, otherwise: str = "allow") -> DataFrame:
    """page_id, host, path, the winning rule or null, the verdict.

    The rules are joined like any table: Spark broadcasts them only while they are below its
    threshold.  Of the rules only the largest number of labels and the path lengths (of which
    there are no more than the longest path has characters) are gathered, in one row.
    """
    rules = rules.where("host is not null and path is not null").select("verdict", ascii_lower(F.col("host")).alias("r_host"), F.col("path").alias("r_path"))
    shape = rules.agg(F.coalesce(F.max(F.size(F.split("r_host", r"\."))), F.lit(0)).alias("labels"), F.collect_set(F.length("r_path")).alias("lengths")).first()
    digest = F.sha2(F.concat(F.col("r_host"), F.lit(" "), F.col("r_path")), 256)
    keyed = rules.groupBy("r_host", "r_path").agg(F.max("verdict").alias("verdict")).select(
        digest.alias("digest"), F.substring(digest, 1, PREFIX).alias("key"), F.concat("r_host", "r_path").alias("rule"), "verdict"
    )
    host, path = url_parts(F.col("url"))
    urls = pages.select(F.monotonically_increasing_id().alias("row"), F.col("page_id").cast("long").alias("page_id"), host.alias("host"), path.alias("path"))
    lengths = F.array(*[F.lit(n) for n in sorted(shape.lengths)]) if shape.lengths else F.array().cast("array<int>")
    tried = urls.withColumn("digest", F.explode_outer(F.transform(expressions(F.col("host"), F.col("path"), F.lit(shape.labels), lengths), lambda e: F.sha2(e, 256))))
    found = tried.withColumn("key", F.substring("digest", 1, PREFIX)).join(keyed.withColumnRenamed("digest", "full"), "key", "left")
    best = F.max(F.when(F.col("digest") == F.col("full"), F.struct(F.length("rule").alias("n"), "rule", "verdict"))).alias("best")
    return found.groupBy("row", "page_id", "host", "path").agg(best).select(
        "page_id", "host", "path", F.col("best.rule").alias("rule"), F.coalesce("best.verdict", F.lit(otherwise)).alias("verdict")
    )


def op9_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judge(table(spark, sf_dir, "pages"), rule_frame(spark))


OP9_SQL = r"""
WITH rules(verdict, r_host, r_path) AS (VALUES ('block', 'net', '/'), ('allow', 'example.net', '/en/'), ('block', 'example.com', '/de/'), ('allow', 'org', '/fr/')),
u AS (
  SELECT row_number() OVER () AS n, page_id,
    translate(coalesce(regexp_extract(url, '(?s)^.*?://([^/?#]*)([^?#]*)', 1), ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
    coalesce(regexp_extract(url, '(?s)^.*?://([^/?#]*)([^?#]*)', 2), '') AS path
  FROM pages),
fit AS (
  SELECT n, r_host || r_path AS rule, verdict, row_number() OVER (PARTITION BY n ORDER BY length(r_host || r_path) DESC) AS k
  FROM u JOIN rules ON (host = r_host OR ends_with(host, '.' || r_host)) AND starts_with(path, r_path))
SELECT page_id, host, path, rule, coalesce(verdict, 'allow') AS verdict
FROM u LEFT JOIN (SELECT * FROM fit WHERE k = 1) f USING (n)
"""
