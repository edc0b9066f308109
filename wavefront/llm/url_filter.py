"""URL filters: host-suffix and path-prefix expressions, short hash prefixes, full digests.

Every distinct (host, path) is expanded into the expressions that a rule could equal:
each suffix of the host with as many labels as some rule has, times each prefix of the path
whose length some rule has (rule paths fit as plain string prefixes).  Expressions and rules meet in
an equi-join on the first ``PREFIX_HEX`` digits of a sha-256; a hit counts only when the
whole digest agrees.  Among confirmed rules the longest wins (ties: the smallest rule text,
block before allow).

Work is per distinct (host, path), so a URL that fills a third of the rows is expanded
once; rules are broadcast only while their counted number allows and shuffled otherwise.

Defined cases: null URL or one without ``://`` has empty host and path and fits no rule;
null ids and repeated rows are kept as they are; an empty rule list gives the default
verdict everywhere; other columns of the input are ignored.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import shared

#: The production rules as (host, path, verdict).
RULES = (
    ("com", "/en/", "block"),
    ("example.com", "/en/7", "allow"),
    ("net", "/de/", "allow"),
    ("example.net", "/de/8", "block"),
    ("org", "/es/", "block"),
)
PREFIX_HEX = 8
DEFAULT = "allow"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def host_of(url: Column) -> Column:
    return F.translate(F.regexp_extract(F.coalesce(url, F.lit("")), r"(?s)^.*?://([^/?#]*)", 1), UPPER, LOWER)


def path_of(url: Column) -> Column:
    return F.regexp_extract(F.coalesce(url, F.lit("")), r"(?s)^.*?://[^/?#]*([^?#]*)", 1)


def rules_frame(spark: SparkSession, rules: Sequence[tuple[str, str, str]]) -> DataFrame:
    """Rules with their digests; a later repeat of the same (host, path) is ignored."""
    rows = {(h, p): v for h, p, v in reversed(rules)}
    df = spark.createDataFrame([(h, p, v) for (h, p), v in rows.items()], "rule_host string, rule_path string, rule_verdict string")
    whole = F.concat("rule_host", F.lit("\n"), "rule_path")
    return df.select(
        F.sha2(whole, 256).alias("rule_digest"),
        F.concat("rule_host", "rule_path").alias("rule"),
        "rule_verdict",
        F.length("rule_path").alias("path_length"),
    ).withColumn("rule_prefix", F.substring("rule_digest", 1, PREFIX_HEX))


def expressions(host: Column, path: Column, label_counts: Sequence[int], path_lengths: Sequence[int]) -> Column:
    """All digests a rule for this URL could have: host suffixes of as many labels, path prefixes of such lengths."""
    suffixes = F.array_distinct(F.array(*[F.substring_index(host, ".", -k) for k in label_counts] or [F.lit(None).cast("string")]))
    prefixes = F.filter(
        F.array(*[F.when(F.length(path) >= n, F.substring(path, 1, n) if n else F.lit("")) for n in path_lengths] or [F.lit(None).cast("string")]),
        lambda p: p.isNotNull(),
    )
    return F.flatten(F.transform(suffixes, lambda h: F.transform(prefixes, lambda p: F.sha2(F.concat(h, F.lit("\n"), p), 256))))


def judge(pages: DataFrame, rules: Sequence[tuple[str, str, str]] = RULES, default: str = DEFAULT, url_col: str = "url") -> DataFrame:
    """(row, uf_host, uf_path, uf_rule, uf_verdict): ``row`` holds the columns of ``pages``."""
    spark = pages.sparkSession
    split = shared.packed(pages, url_col).withColumns({"uf_host": host_of(F.col(url_col)), "uf_path": path_of(F.col(url_col))}).drop(url_col)
    table = rules_frame(spark, rules)
    labels, lengths = sorted({h.count(".") + 1 for h, _, _ in rules}), sorted({len(p) for _, p, _ in rules})
    urls = split.where("uf_host <> ''").select("uf_host", "uf_path").distinct()
    asked = urls.withColumn("digest", F.explode(expressions(F.col("uf_host"), F.col("uf_path"), labels, lengths)))
    side = F.broadcast(table) if len(rules) <= shared.BROADCAST_ROWS else table
    hits = asked.withColumn("rule_prefix", F.substring("digest", 1, PREFIX_HEX)).join(side, "rule_prefix").where("digest = rule_digest")
    best = hits.groupBy("uf_host", "uf_path").agg(
        F.min(F.struct((-F.length("rule")).alias("shorter"), F.col("rule"), F.when(F.col("rule_verdict") == "block", 0).otherwise(1).alias("lenient"))).alias("best")
    )
    verdicts = best.select(F.col("uf_host").alias("v_host"), F.col("uf_path").alias("v_path"), F.col("best.rule").alias("uf_rule"), F.when(F.col("best.lenient") == 0, "block").otherwise("allow").alias("uf_found"))
    return (
        split.join(verdicts, (F.col("uf_host") == F.col("v_host")) & (F.col("uf_path") == F.col("v_path")), "left")
        .withColumn("uf_verdict", F.coalesce("uf_found", F.lit(default)))
        .drop("v_host", "v_path", "uf_found")
    )


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = shared.table(spark, sf_dir, "pages").select("page_id", "url")
    return judge(pages).select("row.page_id", F.col("uf_host").alias("host"), F.col("uf_path").alias("path"), F.col("uf_rule").alias("rule"), F.col("uf_verdict").alias("verdict"))


ORACLE = r"""
WITH cut AS (
  SELECT page_id, CASE WHEN strpos(url, '://') > 0 THEN substr(url, strpos(url, '://') + 3) ELSE '' END AS rest FROM pages
), split AS (
  SELECT page_id, translate(regexp_extract(coalesce(rest, ''), '^[^/?#]*'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
         regexp_extract(coalesce(rest, ''), '^[^/?#]*([^?#]*)', 1) AS path FROM cut
), rules(h, p, v) AS (
  VALUES ('com', '/en/', 'block'), ('example.com', '/en/7', 'allow'), ('net', '/de/', 'allow'), ('example.net', '/de/8', 'block'), ('org', '/es/', 'block')
), judged AS (
  SELECT DISTINCT s.host, s.path, first(r.h || r.p) OVER w AS rule, first(r.v) OVER w AS verdict
  FROM split s JOIN rules r ON (s.host = r.h OR suffix(s.host, '.' || r.h)) AND prefix(s.path, r.p)
  WINDOW w AS (PARTITION BY s.host, s.path ORDER BY length(r.h || r.p) DESC)
)
SELECT s.page_id, s.host, s.path, j.rule, coalesce(j.verdict, 'allow') AS verdict
FROM split s LEFT JOIN judged j ON s.host = j.host AND s.path = j.path
"""
