"""URL filter rules by a sort-merge range join.

A host written backwards, label by label, turns "this host and its subdomains" into one interval of keys, and a path
prefix is an interval of paths. Intervals of prefixes are nested or apart, so a sweep over the sorted keys that keeps a
stack of the open ones finds the innermost rule. The stack lives in two windows: the running sum of +1 (interval opens)
and -1 (it closes) is the height, and the last interval opened at the present height is the top.

Two sweeps are made: over host keys (innermost host that has rules), then, for it and each host above it, over paths.
Urls are first reduced to distinct (host, path) pairs; in each sweep they are dealt out by a salt, and the
intervals are repeated per salt, so no host, however large, meets in one task.

Defined results: null urls and urls without "://" have an empty host and path; no rule fits those. Of two rules
with the same host and path, "block" holds. The longest rule is the one with the longest host and path
together, then the longest host. Without any rule the default verdict is given. Clashing column names: ``rule``,
``verdict``, ``host`` and ``path`` of the input are replaced.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from layoutpilot.llm.common import ascii_lower, n_partitions, table

#: The rules of the contract as (host, path, verdict).
RULES = (("net", "/", "block"), ("example.net", "/en/", "allow"), ("example.com", "/de/", "block"), ("org", "/fr/", "allow"))
#: Above every character that a host or path can hold.
TOP = "\U0010ffff"
#: Below every character of a label, so that a host sorts before its subdomains.
SEP = "\u0001"


def split_url(df: DataFrame, url_col: str = "url") -> DataFrame:
    u = F.coalesce(F.col(url_col), F.lit(""))
    pattern = r"(?s)^.*?://([^/?#]*)([^?#]*)"
    return df.withColumns({"__host": ascii_lower(F.regexp_extract(u, pattern, 1)), "__path": F.regexp_extract(u, pattern, 2)})


def _host_key(c):
    return F.concat(F.array_join(F.reverse(F.split(c, r"\.")), SEP), F.lit(SEP))


def innermost(points: DataFrame, intervals: DataFrame, group: list[str], carried: str) -> DataFrame:
    """For each point (group, key, ...) the ``carried`` column of the innermost interval (group, key = prefix) around it, or null."""
    salts, cols = n_partitions(points.sparkSession), [c for c in points.columns if c not in (*group, "key")]
    base = [F.col(c) for c in group]
    dealt = points.select(*base, "key", F.lit(1).alias("kind"), F.lit(0).alias("step"), F.lit(None).cast("string").alias(carried), F.struct(*cols).alias("point"), F.pmod(F.xxhash64(*points.columns), F.lit(salts)).cast("int").alias("salt"))
    copies = intervals.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    blank = F.lit(None).cast(dealt.schema["point"].dataType).alias("point")
    opens = copies.select(*base, "key", F.lit(0).alias("kind"), F.lit(1).alias("step"), carried, blank, "salt")
    closes = copies.select(*base, F.concat("key", F.lit(TOP)).alias("key"), F.lit(2).alias("kind"), F.lit(-1).alias("step"), F.lit(None).cast("string").alias(carried), blank, "salt")
    running = (Window.unboundedPreceding, Window.currentRow)
    swept = dealt.unionByName(opens).unionByName(closes).withColumn("height", F.sum("step").over(Window.partitionBy("salt", *group).orderBy("key", "kind").rowsBetween(*running)))
    top = F.last(carried, ignorenulls=True).over(Window.partitionBy("salt", *group, "height").orderBy("key", "kind").rowsBetween(*running))
    swept = swept.withColumn("__top", F.when(F.col("height") > 0, top))
    return swept.where("kind = 1").select(*group, "key", *[F.col("point")[c].alias(c) for c in cols], F.col("__top").alias(carried))


def url_verdicts(pages: DataFrame, rules: DataFrame, url_col: str = "url", default: str = "allow") -> DataFrame:
    """``pages`` with host, path, rule and verdict; ``rules`` has host, path and verdict."""
    rules = rules.groupBy("host", "path").agg(F.max("verdict").alias("verdict"))
    plain = pages.drop("host", "path", "rule", "verdict")
    parts = split_url(plain, url_col)
    urls = parts.select("__host", "__path").distinct().where("__host <> ''")
    hosts = rules.select("host").distinct().select(_host_key(F.col("host")).alias("key"), F.col("host").alias("node"))
    inner = innermost(urls.withColumn("key", _host_key(F.col("__host"))), hosts, [], "node").where("node is not null")
    labels = F.split("node", r"\.")
    above = F.transform(F.sequence(F.lit(1), F.size(labels)), lambda i: F.array_join(F.slice(labels, i, F.size(labels)), "."))
    points = inner.select("__host", "__path", F.explode(above).alias("node"), F.col("__path").alias("key"))
    spans = rules.select(F.col("host").alias("node"), F.col("path").alias("key"), F.concat_ws(SEP, "host", "path", "verdict").alias("fit"))
    found = innermost(points, spans, ["node"], "fit").where("fit is not null").withColumn("f", F.split("fit", SEP))
    rule = F.concat(F.col("f")[0], F.col("f")[1])
    best = found.groupBy("__host", "__path").agg(F.max(F.struct(F.length(rule), F.length(F.col("f")[0]), rule.alias("rule"), F.col("f")[2].alias("verdict"))).alias("b"))
    best = best.select(F.col("__host").alias("h"), F.col("__path").alias("p"), "b.rule", "b.verdict")
    out = parts.join(best, (F.col("__host") == F.col("h")) & (F.col("__path") == F.col("p")), "left")
    return out.select(*plain.columns, F.col("__host").alias("host"), F.col("__path").alias("path"), "rule", F.coalesce("verdict", F.lit(default)).alias("verdict"))


def op6(spark, sf_dir):
    rules = spark.range(1).select(F.inline(F.array(*[F.struct(*[F.lit(v).alias(c) for c, v in zip(("host", "path", "verdict"), r, strict=True)]) for r in RULES])))
    pages = table(spark, sf_dir, "pages").select("page_id", "url")
    return url_verdicts(pages, rules).select("page_id", "host", "path", "rule", "verdict")


ORACLE = r"""
WITH p AS (SELECT row_number() OVER () AS rid, page_id, coalesce(url, '') AS u FROM pages),
s AS (SELECT rid, page_id, lower(regexp_extract(u, '(?s)^.*?://([^/?#]*)([^?#]*)', 1)) AS host, regexp_extract(u, '(?s)^.*?://([^/?#]*)([^?#]*)', 2) AS path FROM p),
r(rh, rp, rv) AS (VALUES ('net', '/', 'block'), ('example.net', '/en/', 'allow'), ('example.com', '/de/', 'block'), ('org', '/fr/', 'allow')),
m AS (SELECT rid, page_id, host, path, rh || rp AS rule, rv, row_number() OVER (PARTITION BY rid ORDER BY length(rh || rp) DESC NULLS LAST, length(rh) DESC NULLS LAST) AS k
  FROM s LEFT JOIN r ON (host = rh OR ends_with(host, '.' || rh)) AND starts_with(path, rp))
SELECT page_id, host, path, rule, coalesce(rv, 'allow') AS verdict FROM m WHERE k = 1
"""
