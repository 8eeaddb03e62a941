"""URL rules: host-suffix and path-prefix expressions, joined on short hash prefixes.

Every distinct (host, path) is expanded into each suffix of its host at a label boundary, and each prefix of
its path as long as some rule's path.  Expressions meet rules by an equi-join on 32 bits of their digest;
the full digest then confirms, and the longest rule wins.  Only DataFrame functions are used.

Only the last labels of a host are expanded, as many as the rule with the most labels has; longer suffixes match
nothing.  URLs without a host match nothing either and are spread by their key, so they never meet in one task.

Defined results: a null url, or one without ``://``, has an empty host and path and matches nothing; a url may be as
long as a row can be; repeated pages keep all their rows; of equally long rules the longer host wins, then block;
without a rule the verdict is ``allow``; no rules allow everything; an empty table gives an empty result; other columns
are dropped.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, functions as F

from .scratch import staged

#: Fixed values of the query's contract: host, path, verdict.
RULES = [("net", "/", "block"), ("example.net", "/en/", "allow"), ("example.com", "/de/", "block"), ("org", "/fr/", "allow")]
DEFAULT = "allow"


def host_of(url: str = "url") -> Column:
    return F.translate(F.regexp_extract(F.coalesce(url, F.lit("")), r"(?s)^.*?://([^/?#]*)", 1), "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def path_of(url: str = "url") -> Column:
    return F.regexp_extract(F.coalesce(url, F.lit("")), r"(?s)^.*?://[^/?#]*([^?#]*)", 1)


def rule_table(spark: SparkSession, rules: list[tuple[str, str, str]]) -> DataFrame:
    return spark.createDataFrame(rules, "rule_host string, rule_path string, rule_verdict string").dropDuplicates()


def _digest(host: Column, path: Column) -> Column:
    return F.sha2(F.concat(host, F.lit("\n"), path), 256)


def _short(digest: Column) -> Column:
    return F.conv(F.substring(digest, 1, 8), 16, 10).cast("long")


def judge(pages: DataFrame, rules: DataFrame, url: str = "url", key: str = "page_id", default: str = DEFAULT) -> DataFrame:
    """key, host, path, rule (null without one) and verdict, a row per page."""
    spark = pages.sparkSession
    split = pages.select(F.col(key), host_of(url).alias("host"), path_of(url).alias("path"))
    listed = rules.withColumn("digest", _digest(F.col("rule_host"), F.col("rule_path"))).withColumn("short", _short(F.col("digest")))
    # Bounded by the longest path and by the most labels of a rule: which prefixes and suffixes can match at all.
    lengths = [r[0] for r in rules.select(F.length("rule_path")).distinct().collect()]
    most = rules.agg(F.max(F.size(F.split("rule_host", r"\.")))).first()[0] or 0
    labels = F.slice(F.split("host", r"\."), F.greatest(F.size(F.split("host", r"\.")) - most + 1, F.lit(1)), F.lit(max(most, 1)))
    suffixes = F.transform(F.sequence(F.lit(1), F.size("labels")), lambda i: F.array_join(F.slice("labels", i, F.size("labels")), "."))
    prefixes = F.filter(F.array(*[F.when(F.length("path") >= n, F.substring("path", 1, n)) for n in sorted(lengths)] or [F.lit(None).cast("string")]), lambda p: p.isNotNull())
    expressions = (
        split.select("host", "path").where("host != ''").distinct()
        .select("host", "path", labels.alias("labels"), prefixes.alias("prefixes"))
        .select("host", "path", F.explode(suffixes).alias("suffix"), "prefixes")
        .select("host", "path", "suffix", F.explode("prefixes").alias("prefix"))
        .withColumn("full", _digest(F.col("suffix"), F.col("prefix")))
        .withColumn("short", _short(F.col("full")))
    )
    order = F.struct(
        (F.length("rule_host") + F.length("rule_path")).alias("size"), F.length("rule_host").alias("host_size"),
        (F.col("rule_verdict") == "block").alias("blocks"), F.concat("rule_host", "rule_path").alias("rule"), F.col("rule_verdict").alias("verdict"),
    )
    best = (
        expressions.join(listed, "short")
        .where((F.col("full") == F.col("digest")) & (F.col("suffix") == F.col("rule_host")) & (F.col("prefix") == F.col("rule_path")))
        .groupBy("host", "path").agg(F.max(order).alias("best"))
        .select("host", "path", F.col("best.rule").alias("rule"), F.col("best.verdict").alias("verdict"))
    )
    best = staged(best.withColumn("spread", F.lit(0).cast("long")), "url_rules")  # a table: a common URL's rows can then be dealt among tasks
    spread = split.withColumn("spread", F.when(F.col("host") == "", F.pmod(F.xxhash64(key), F.lit(1 << 20)) + 1).otherwise(0))
    return spread.join(best, ["host", "path", "spread"], "left").select(key, "host", "path", "rule", F.coalesce("verdict", F.lit(default)).alias("verdict"))


SQL = """
WITH cut AS (
  SELECT page_id, CASE WHEN instr(url, '://') > 0 THEN substr(url, instr(url, '://') + 3) ELSE '' END AS rest FROM pages
), parts AS (
  SELECT page_id, translate(regexp_extract(rest, '^[^/?#]*'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
         regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) AS path FROM cut
), rules(rh, rp, v) AS (VALUES ('net', '/', 'block'), ('example.net', '/en/', 'allow'), ('example.com', '/de/', 'block'), ('org', '/fr/', 'allow')),
hits AS (
  SELECT page_id, host, path, rh || rp AS rule, v, row_number() OVER (PARTITION BY page_id ORDER BY length(rh || rp) DESC NULLS LAST) AS k
  FROM parts LEFT JOIN rules ON (host = rh OR ends_with(host, '.' || rh)) AND starts_with(path, rp)
)
SELECT page_id, host, path, rule, coalesce(v, 'allow') AS verdict FROM hits WHERE k = 1
"""
