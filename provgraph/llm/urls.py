"""URL filters by host suffix and path prefix, in DataFrame functions only.

Each distinct (host, path) is expanded into the expressions that a rule could have: every
suffix of the host of as many labels as some rule has, with every prefix of the path of a
length that some rule uses. Expressions meet rules by an equi-join on the first bytes of their SHA-256; the whole
digest is compared next, and the longest rule wins (block before allow where two equal
rules disagree).

A rule reads ``host/path``: it fits its host and all subdomains if the path starts with
the rule's. Edge cases: a null URL or one without ``://`` has an empty host and path; an
empty host fits no rule; repeated rows are judged alike; an empty table gives no rows;
extra columns are ignored.
"""

from __future__ import annotations

import string

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import broadcast_if_small

#: Hexadecimal digits of the digest that are joined on.
SHORT = 8
#: The most rules that are broadcast; more are joined by shuffling.
BROADCAST_RULES = 200_000
#: The rules of the query.
RULES = (("block", "net/"), ("allow", "example.net/en/"), ("block", "example.com/de/"), ("allow", "org/fr/"))


def after_scheme(url: Column) -> Column:
    at = F.instr(url, "://")
    return F.when(at > 0, F.substr(url, at + 3)).otherwise(F.lit(""))


def host(rest: Column) -> Column:
    return F.translate(F.regexp_extract(rest, r"^([^/?#]*)", 1), string.ascii_uppercase, string.ascii_lowercase)


def path(rest: Column) -> Column:
    return F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1)


def parsed(pages: DataFrame) -> DataFrame:
    rest = after_scheme(F.coalesce("url", F.lit("")))
    return pages.select("page_id", host(rest).alias("host"), path(rest).alias("path"))


def rule_table(spark, rules=RULES) -> DataFrame:
    rows = [(verdict, rule, rule.split("/", 1)[0], "/" + rule.split("/", 1)[1]) for verdict, rule in rules]
    return spark.createDataFrame(rows, "verdict string, rule string, rule_host string, rule_path string")


def expressions(keys: DataFrame, labels: list[int], lengths: list[int]) -> DataFrame:
    """host, path and, in ``expression``, each host suffix of so many ``labels`` joined with each path
    prefix of one of the ``lengths``: as many as rules differ in, however long the host is."""
    n_labels = F.length("host") - F.length(F.replace(F.col("host"), F.lit("."), F.lit(""))) + 1
    keys = keys.withColumn("n_labels", n_labels)
    suffixes = F.array_compact(F.array(*[F.when(F.col("n_labels") >= n, F.substring_index("host", ".", -n)) for n in labels]))
    prefixes = F.transform(F.filter(F.array(*[F.lit(n) for n in lengths]), lambda n: n <= F.length("path")), lambda n: F.substr("path", F.lit(1), n))
    with_suffix = keys.where("host <> ''").withColumn("suffix", F.explode(suffixes))
    return with_suffix.withColumn("prefix", F.explode(prefixes)).select("host", "path", F.concat("suffix", "prefix").alias("expression"))


def judge(pages: DataFrame, rules: DataFrame | None = None, default: str = "allow") -> DataFrame:
    """page_id, host, path, rule (null if none fits) and verdict."""
    rules = rule_table(pages.sparkSession) if rules is None else rules
    # as many rows as there are different lengths of a path or numbers of labels in rules
    lengths = sorted(r[0] for r in rules.select(F.length("rule_path")).distinct().collect())
    labels = sorted(r[0] for r in rules.select(F.size(F.split("rule_host", r"\."))).distinct().collect())
    rows = parsed(pages)
    keyed = rules.select("verdict", "rule", F.sha2(F.concat("rule_host", "rule_path"), 256).alias("rule_digest"))
    keyed = broadcast_if_small(keyed.withColumn("short", F.substr("rule_digest", F.lit(1), F.lit(SHORT))), BROADCAST_RULES)
    asked = expressions(rows.select("host", "path").distinct(), labels or [1], lengths or [1]).withColumn("digest", F.sha2("expression", 256))
    fits = asked.withColumn("short", F.substr("digest", F.lit(1), F.lit(SHORT))).join(keyed, "short").where("digest = rule_digest")
    order = F.struct(F.length("rule").alias("n"), (F.col("verdict") == "block").alias("b"))
    best = fits.groupBy("host", "path").agg(F.max_by(F.struct("rule", "verdict"), order).alias("best"))
    joined = rows.join(best, ["host", "path"], "left")
    return joined.select("page_id", "host", "path", F.col("best.rule").alias("rule"), F.coalesce("best.verdict", F.lit(default)).alias("verdict"))


ORACLE_SQL = """
with rest as (
  select page_id, case when url is null or position('://' in url) = 0 then '' else substr(url, position('://' in url) + 3) end as rest from pages
), part as (
  select page_id, translate(regexp_extract(rest, '^([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') as host,
         regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) as path from rest
), rules(verdict, rule, rule_host, rule_path) as (
  values ('block', 'net/', 'net', '/'), ('allow', 'example.net/en/', 'example.net', '/en/'), ('block', 'example.com/de/', 'example.com', '/de/'), ('allow', 'org/fr/', 'org', '/fr/')
)
select page_id, host, path,
  (select rule from rules where (host = rule_host or ends_with(host, '.' || rule_host)) and starts_with(path, rule_path) order by length(rule) desc limit 1) as rule,
  coalesce((select verdict from rules where (host = rule_host or ends_with(host, '.' || rule_host)) and starts_with(path, rule_path) order by length(rule) desc limit 1), 'allow') as verdict
from part
"""
