"""Mixing sources to target weights.

Words are summed per source (map-side first), the shares are water-filled in closed form over one row per source, and
each document is emitted floor(rate) times plus one more copy by a coin that is a hash of the seed and its id.

Closed form of the refilling: with caps c_i, weights w_i, sources ordered by c_i / w_i, the amount placed at level x is
the smallest of the lines (caps before j) + x * (weights from j on), so the level is the largest root of these lines.

Defined results: null text has size 0; a null source is a source of its own, ordered last; repeated rows of one id share
a coin; a row without id has the coin of the empty id; a source without words has target 0; very long texts are counted whole;
an empty table gives an empty table. Clashing names: ``with_copies`` replaces columns of the input that are called as one of
its results; ``mixed`` returns the columns of the input as they are, whatever their names.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from layoutpilot.llm.common import WORD, table, written

#: A rates table of up to so many rows (under 20 MB with names of 100 bytes) is broadcast; beyond it, a skew-aware join.
BROADCAST_SOURCES = 100_000
WEIGHTS = (5, 2, 1)


def sized(docs: DataFrame, text_col: str = "text") -> DataFrame:
    return docs.withColumn("__size", F.coalesce(F.regexp_count(F.col(text_col), F.lit(WORD)), F.lit(0)).cast("long"))


def source_targets(docs: DataFrame, source_col: str = "source", share: float = 1.5, cap: float = 2.0, weights: tuple[int, ...] = WEIGHTS) -> DataFrame:
    """One row per source of a sized input: __src, source_size, target, rate. Written to the shared folder."""
    per = docs.groupBy(F.col(source_col).alias("__src")).agg(F.sum("__size").alias("source_size"))
    named = Window.orderBy(F.col("__src").asc_nulls_last())
    per = per.withColumn("w", F.element_at(F.array(*[F.lit(x) for x in weights]), (F.row_number().over(named) - 1) % len(weights) + 1))
    per = per.withColumn("cap", F.col("source_size") * F.lit(cap)).withColumn("r", F.col("cap") / F.col("w"))
    filled = Window.orderBy("r", F.col("__src").asc_nulls_last())
    before = F.coalesce(F.sum("cap").over(filled.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0))
    rest = F.sum("w").over(filled.rowsBetween(0, Window.unboundedFollowing))
    whole = Window.partitionBy()
    per = per.withColumn("root", (F.sum("source_size").over(whole) * F.lit(share) - before) / rest)
    per = per.withColumn("level", F.max("root").over(whole))
    per = per.withColumn("target", F.least("cap", F.col("level") * F.col("w")))
    per = per.withColumn("rate", F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(F.lit(0.0)))
    return written(per.select("__src", "source_size", "target", "rate"), "mix-rates")


def with_copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", seed: str = "mix-1", **how) -> DataFrame:
    """``docs`` with __size, __src, source_size, target, rate and __copies."""
    docs = docs.drop(*{"__size", "__src", "source_size", "target", "rate", "__copies"} - {id_col, text_col, source_col})
    docs = sized(docs, text_col)
    rates = source_targets(docs.select(source_col, "__size"), source_col, **how)
    small = rates.limit(BROADCAST_SOURCES + 1).count() <= BROADCAST_SOURCES
    docs = docs.join(F.broadcast(rates) if small else rates, docs[source_col].eqNullSafe(rates["__src"]), "left")
    coin = F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}:"), F.coalesce(F.col(id_col).cast("string"), F.lit("")))), 1, 8), 16, 10).cast("double") / F.lit(4294967296.0)
    whole = F.floor("rate")
    return docs.withColumn("__copies", (whole + F.when(coin < F.col("rate") - whole, 1).otherwise(0)).cast("int"))


def mixed(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", **how) -> DataFrame:
    """The mix itself: each row as often as its copies say, with the columns of ``docs``."""
    names = docs.columns
    packed = docs.select(F.struct(*names).alias("__row"), F.col(id_col).alias("__id"), F.col(text_col).alias("__text"), F.col(source_col).alias("__source"))
    out = with_copies(packed, "__id", "__text", "__source", **how).where("__copies > 0")
    return out.select("__row", F.explode(F.sequence(F.lit(1), F.col("__copies"))).alias("__k")).select("__row.*")


def op4(spark, sf_dir):
    out = with_copies(table(spark, sf_dir, "documents").select("doc_id", "source", "text"))
    return out.select("doc_id", F.col("__size").alias("size"), "source_size", "target", (F.col("__size") * F.col("__copies")).alias("taken"))


ORACLE = r"""
WITH d AS (SELECT doc_id, source, coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0) AS size FROM documents),
p AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size, [5, 2, 1][(row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1] AS w FROM d GROUP BY source),
c AS (SELECT *, source_size * CAST(2 AS DOUBLE) AS cap, source_size * CAST(2 AS DOUBLE) / w AS r FROM p),
l AS (SELECT *, (sum(source_size) OVER () * CAST(1.5 AS DOUBLE) - coalesce(sum(cap) OVER (ORDER BY r, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))
   / sum(w) OVER (ORDER BY r, source NULLS LAST ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS root FROM c),
t AS (SELECT source, source_size, least(cap, max(root) OVER () * w) AS target FROM l),
x AS (SELECT doc_id, size, source_size, target, CASE WHEN source_size > 0 THEN target / source_size ELSE 0 END AS rate,
   CAST('0x' || substr(md5('mix-1:' || coalesce(CAST(doc_id AS VARCHAR), '')), 1, 8) AS BIGINT) / 4294967296.0 AS coin
   FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source)
SELECT doc_id, CAST(size AS BIGINT) AS size, source_size, target,
  CAST(size * (floor(rate) + CASE WHEN coin < rate - floor(rate) THEN 1 ELSE 0 END) AS BIGINT) AS taken FROM x
"""
