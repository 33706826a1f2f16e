"""URL filters: allow and block rules on (host and its subdomains, path prefix), found through hashed expressions.

Native DataFrame operations only. Each distinct (host, leading path) is expanded into every host suffix and every path
prefix that some rule could have; each expression is hashed, joined to the rules on a short prefix of its digest, confirmed
on the full digest and reduced to the rule that wins. The expansion runs on distinct keys, so a host that holds a third of
all pages is expanded once, and its rows are dealt to many tasks when they meet its rule; a broadcast of the rules is left to
the optimiser's size check.

Defined results: a null url, or one without ``://``, has an empty host and path, no rule and the default verdict. Of
rules that fit, the longest string wins; at equal length the longer host, then ``block``. Every input row gives one row.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import ascii_lower, materialise, salted_join, table

#: (host, path, verdict) of the query's contract.
CONTRACT_RULES = [
    ("com", "/", "allow"),
    ("example.com", "/en/", "block"),
    ("www.example.com", "/en/", "allow"),
    ("net", "/es/", "block"),
    ("net", "/fr/", "block"),
]
DEFAULT_VERDICT = "allow"
PREFIX_HEX = 8  #: digits of the digest that the join compares


def host_and_path(url: Column) -> tuple[Column, Column]:
    sep = F.instr(url, "://")
    rest = F.when(sep > 0, url.substr(sep + F.lit(3), F.char_length(url))).otherwise(F.lit(""))
    host_raw = F.regexp_extract(rest, r"^([^/?#]*)", 1)
    tail = F.when(sep > 0, rest.substr(F.char_length(host_raw) + F.lit(1), F.char_length(rest))).otherwise(F.lit(""))
    path = F.regexp_extract(tail, r"^([^?#]*)", 1)
    return F.coalesce(ascii_lower(host_raw), F.lit("")), F.coalesce(path, F.lit(""))


def make_rules(spark: SparkSession, rules) -> DataFrame:
    """Rules as a table: host (lower case), path, verdict."""
    rows = [F.struct(F.lit(h).alias("host"), F.lit(p).alias("path"), F.lit(v).alias("verdict")) for h, p, v in rules]
    if not rows:
        return spark.createDataFrame([], "host string, path string, verdict string")
    return spark.range(1).select(F.inline(F.array(*rows)))


def apply_rules(urls: DataFrame, rules: DataFrame, url_col: str = "url", default: str = DEFAULT_VERDICT) -> DataFrame:
    """``urls`` with host, path, rule and verdict; input columns of those names are replaced."""
    keep = [c for c in urls.columns if c.lower() not in ("host", "path", "rule", "verdict")]
    host, path = host_and_path(F.col(url_col))
    hashed = (
        rules.where(F.col("host").isNotNull() & F.col("path").isNotNull() & F.col("verdict").isNotNull())
        .select(ascii_lower(F.col("host")).alias("r_host"), F.col("path").alias("r_path"), "verdict")
        .groupBy("r_host", "r_path")
        .agg(F.max("verdict").alias("r_verdict"))  # 'block' sorts after 'allow'
        .withColumn("r_digest", F.sha2(F.concat("r_host", "r_path"), 256))
    )
    shape = hashed.agg(
        F.sort_array(F.collect_set(F.size(F.split("r_host", r"\.")))).alias("labels"),  # distinct sizes, not rules
        F.sort_array(F.collect_set(F.char_length("r_path"))).alias("lengths"),
    ).first()
    labels, lengths = shape["labels"] or [], shape["lengths"] or []
    longest = max(lengths, default=0)
    rows = urls.select(*keep, host.alias("host"), path.alias("path")).withColumn("_lead", F.substring("path", 1, longest))
    if not labels:
        return rows.select(*keep, "host", "path", F.lit(None).cast("string").alias("rule"), F.lit(default).alias("verdict"))
    parts = F.split("host", r"\.")
    sizes = lambda values: F.lit([int(v) for v in values])  # noqa: E731  one literal, however many lengths the rules have
    suffixes = F.transform(sizes(labels), lambda n: F.when(F.size(parts) >= n, F.array_join(F.slice(parts, -n, n), ".")))
    prefixes = F.transform(sizes(lengths), lambda n: F.when(F.char_length("_lead") >= n, F.left("_lead", n)))
    keys = rows.where("host <> ''").groupBy("host", "_lead").agg(F.count(F.lit(1)).alias("_rows"))
    expressions = (
        keys.select("host", "_lead", "_rows", F.explode(suffixes).alias("e_host"), prefixes.alias("_p"))
        .where("e_host is not null")
        .select("host", "_lead", "_rows", "e_host", F.explode("_p").alias("e_path"))
        .where("e_path is not null")
        .withColumn("e_digest", F.sha2(F.concat("e_host", "e_path"), 256))
    )
    short = lambda c: F.substring(c, 1, PREFIX_HEX)
    e, r = expressions.withColumn("_short", short("e_digest")), hashed.withColumn("_short", short("r_digest"))
    hits = e.join(r, "_short").where((F.col("e_digest") == F.col("r_digest")) & (F.col("e_host") == F.col("r_host")) & (F.col("e_path") == F.col("r_path")))
    rank = F.struct(
        (F.char_length("r_host") + F.char_length("r_path")).alias("n"),
        F.char_length("r_host").alias("h"),
        F.col("r_verdict").alias("v"),
        F.concat("r_host", "r_path").alias("rule"),
    )
    best = materialise(hits.groupBy("host", "_lead").agg(F.max(rank).alias("_best"), F.max("_rows").alias("_rows")), "url-rules")
    return salted_join(rows, best, ["host", "_lead"], "_rows", "left").select(
        *keep,
        "host",
        "path",
        F.col("_best.rule").alias("rule"),
        F.coalesce(F.col("_best.v"), F.lit(default)).alias("verdict"),
    )


def op2_url_filter(spark, sf_dir: str) -> DataFrame:
    pages = table(spark, sf_dir, "pages").select("page_id", "url")
    return apply_rules(pages, make_rules(spark, CONTRACT_RULES)).select("page_id", "host", "path", "rule", "verdict")


OP2_SQL = """
WITH u AS (
  SELECT page_id, url, strpos(url, '://') AS s FROM pages),
p AS (
  SELECT page_id,
         CASE WHEN s > 0 THEN translate(regexp_extract(substr(url, s + 3), '^([^/?#]*)', 1),
              'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') ELSE '' END AS host,
         CASE WHEN s > 0 THEN regexp_extract(substr(url, s + 3), '^[^/?#]*([^?#]*)', 1) ELSE '' END AS path
  FROM u),
r(h, d, v) AS (VALUES ('com', '/', 'allow'), ('example.com', '/en/', 'block'),
  ('www.example.com', '/en/', 'allow'), ('net', '/es/', 'block'), ('net', '/fr/', 'block')),
m AS (
  SELECT p.*, (SELECT max({'n': length(h || d), 'rule': h || d, 'v': v}) FROM r
               WHERE (host = h OR ends_with(host, '.' || h)) AND starts_with(path, d)) AS best
  FROM p)
SELECT page_id, host, path, best.rule AS rule, coalesce(best.v, 'allow') AS verdict FROM m
"""
