"""URL filter by host-suffix and path-prefix expressions.

Each URL is expanded into every suffix of its host joined with every prefix of its path whose length
occurs among the rules; expressions meet rules in an equi-join on the first four bytes of a SHA-256, the whole digest
confirms, and precedence picks one rule. All of it is built-in expressions.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Rules of the query: action, host, path prefix.
RULES = [("block", "com", "/en/"), ("allow", "example.com", "/en/7"), ("allow", "net", "/de/"), ("block", "example.net", "/de/8"), ("block", "org", "/es/")]
#: What a URL without a rule gets.
DEFAULT_VERDICT = "allow"
#: Bytes of the digest in the join key.
PREFIX_BYTES = 4


def split_url(url: Column) -> tuple[Column, Column]:
    """(host, path): host between the first :// and /, ?, # or end, A-Z lower-cased; path from there to ?, # or end."""
    rest = F.when(F.instr(url, "://") > 0, F.expr("substring({u}, instr({u}, '://') + 3)".replace("{u}", "__url"))).otherwise("")
    host = F.regexp_extract(rest, r"^([^/?#]*)", 1)
    path = F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1)
    return F.translate(host, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"), path


def expressions(host: Column, path: Column, lengths: list[int]) -> Column:
    """Array of struct(suffix, prefix): all label-aligned suffixes of the host by the prefixes of the given lengths."""
    labels = F.split(host, r"\.")
    suffixes = F.transform(F.sequence(F.lit(1), F.size(labels)), lambda i: F.array_join(F.slice(labels, i, F.size(labels)), "."))
    fits = F.filter(F.array(*[F.lit(n) for n in lengths]), lambda n: n <= F.char_length(path))
    return F.flatten(F.transform(suffixes, lambda s: F.transform(fits, lambda n: F.struct(s.alias("suffix"), path.substr(F.lit(1), n).alias("prefix")))))


def digest(host: Column, path: Column) -> Column:
    return F.sha2(F.concat(host, F.lit("\n"), path), 256)


def filter_urls(urls: DataFrame, rules: DataFrame, id_col: str = "page_id", url_col: str = "url", default: str = DEFAULT_VERDICT) -> DataFrame:
    """One row per input row: id, host, path, rule (host followed by path, or null), verdict.

    rules: action, host, path. A rule fits its host and all subdomains where the path starts with the rule's path; the rule with
    the most characters of host and path together wins, then the one with the longer host, then block before allow. Null URLs and those without :// have
    empty host and path, fit no rule and get the default. Rules with null parts are ignored, rows that repeat stay, and
    other columns of either table are not looked at. The number of expressions per URL is its labels times the distinct
    path lengths of the rules; rules go to the expressions by broadcast only if Spark knows them to be small.
    """
    rules = rules.select("action", F.lower("host").alias("r_host"), F.col("path").alias("r_path")).dropna().distinct()
    lengths = [r[0] for r in rules.select(F.char_length("r_path")).distinct().orderBy(1).collect()]
    base = urls.select(F.col(id_col).alias("__id"), F.coalesce(F.col(url_col).cast("string"), F.lit("")).alias("__url"))
    host, path = split_url(F.col("__url"))
    base = base.select("__id", host.alias("host"), path.alias("path"))
    if not lengths:
        return base.select(F.col("__id").alias(id_col), "host", "path", F.lit(None).cast("string").alias("rule"), F.lit(default).alias("verdict"))
    keyed = rules.withColumn("r_digest", digest(F.col("r_host"), F.col("r_path"))).withColumn("key", F.substring("r_digest", 1, 2 * PREFIX_BYTES))
    # judged once per distinct host and path, so a host of any heat is one row per path in the join
    distinct = base.select("host", "path").distinct()
    spread = distinct.where("host <> ''").select("host", "path", F.explode(expressions(F.col("host"), F.col("path"), lengths)).alias("e")).withColumn("digest", digest(F.col("e.suffix"), F.col("e.prefix"))).withColumn("key", F.substring("digest", 1, 2 * PREFIX_BYTES))
    hits = spread.join(keyed, "key").where("digest = r_digest AND e.suffix = r_host AND e.prefix = r_path")
    best = hits.groupBy("host", "path").agg(F.max(F.struct((F.char_length("r_host") + F.char_length("r_path")).alias("n"), F.char_length("r_host").alias("h"), F.when(F.col("action") == "block", 1).otherwise(0).alias("b"), "r_host", "r_path", "action")).alias("w"))
    best = best.select(F.col("host").alias("__h"), F.col("path").alias("__p"), F.concat("w.r_host", "w.r_path").alias("rule"), F.col("w.action").alias("action"))
    return base.join(best, (F.col("host") == F.col("__h")) & (F.col("path") == F.col("__p")), "left").select(F.col("__id").alias(id_col), "host", "path", "rule", F.coalesce("action", F.lit(default)).alias("verdict"))


def op4_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet")
    return filter_urls(pages, spark.createDataFrame(RULES, "action string, host string, path string"))


_RULES_SQL = ", ".join(f"('{a}', '{h}', '{p}')" for a, h, p in RULES)
ORACLE_SQL = f"""
WITH rules(action, r_host, r_path) AS (VALUES {_RULES_SQL}),
parts AS (
  SELECT page_id, CASE WHEN strpos(url, '://') > 0 THEN substr(url, strpos(url, '://') + 3) ELSE '' END AS rest FROM pages),
split AS (
  SELECT page_id, translate(regexp_extract(rest, '^([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
         regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) AS path FROM (SELECT page_id, coalesce(rest, '') AS rest FROM parts)),
ranked AS (
  SELECT s.page_id, s.host, s.path, r.r_host || r.r_path AS rule, r.action,
         row_number() OVER (PARTITION BY s.page_id ORDER BY length(r.r_host || r.r_path) DESC NULLS LAST) AS k
  FROM split s LEFT JOIN rules r ON (s.host = r.r_host OR ends_with(s.host, '.' || r.r_host)) AND starts_with(s.path, r.r_path))
SELECT page_id, host, path, rule, coalesce(action, '{DEFAULT_VERDICT}') AS verdict FROM ranked WHERE k = 1
"""
