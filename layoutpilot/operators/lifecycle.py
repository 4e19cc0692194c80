"""The life of a key: what writing costs, when to rewrite, when to suspend."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from layoutpilot.config import DEFAULT
from layoutpilot.functions.columns import write_cost, write_intensity


def write_rates(scans: DataFrame, writes: DataFrame, sizes: DataFrame) -> DataFrame:
    """Write intensity per table; scans count if a prunable atom is among theirs."""
    eligible = F.exists("atoms", lambda a: a["op"] != "opaque")
    n = scans.groupBy("table_id").agg(F.sum(F.when(eligible, 1).otherwise(0)).alias("n_scans"))
    out = writes.join(sizes, "table_id").join(n, "table_id", "left").withColumn("n_scans", F.coalesce("n_scans", F.lit(0)))
    return out.withColumn("intensity", write_intensity(F.col("bytes_written"), F.col("table_bytes"), F.col("n_scans")))


def write_gate(rates: DataFrame, suspend: float = DEFAULT.suspend_at, resume: float = DEFAULT.resume_at) -> DataFrame:
    """suspend above one bar, resume below a lower one, keep between."""
    return rates.withColumn("action", F.when(F.col("intensity") > suspend, "suspend").when(F.col("intensity") < resume, "resume").otherwise("keep"))


def benefit_gap(verified: DataFrame, mix: DataFrame, newest: str) -> DataFrame:
    """Benefit of the newest key on all rows less that of the mix of epochs (layout_id, share), and the cost of rewriting the rest."""
    v = verified.select("layout_id", "verified")
    real = mix.join(v, "layout_id").agg(F.sum(F.col("share") * F.col("verified")).alias("real"), F.sum(F.when(F.col("layout_id") != newest, F.col("share")).otherwise(0.0)).alias("stale"))
    full = v.where(F.col("layout_id") == newest).select(F.col("verified").alias("full"))
    out = full.crossJoin(real).select((F.col("full") - F.col("real")).alias("gap"), write_cost(F.col("stale")).alias("cost"))
    return out.withColumn("rewrite", F.col("gap") > F.col("cost"))


def epoch_of(rows: DataFrame, epochs: DataFrame, at: str) -> DataFrame:
    """Rows with the epoch that was newest when they arrived (epochs: epoch, since; tens of rows)."""
    spans = epochs.selectExpr("epoch", "since", "lead(since) OVER (ORDER BY since) AS upto")
    return rows.join(F.broadcast(spans), (F.col(at) >= F.col("since")) & (F.col("upto").isNull() | (F.col(at) < F.col("upto")))).drop("since", "upto")


def user_key(table_id: Column, keys: list[str]) -> Column:
    """A stand-in for what a user picked: fixed by the table's hash."""
    n = F.conv(F.substring(F.md5(table_id.cast("string")), 1, 4), 16, 10).cast("long") % len(keys)
    return F.element_at(F.array(*[F.lit(k) for k in keys]), (n + 1).cast("int"))


def user_columns(table_id: Column, columns: list[str], most: int = 4) -> Column:
    """A stand-in for a user's key of 1 to ``most`` columns: md5 of the table picks how many and ranks which (sorted names)."""
    digit = F.conv(F.substring(F.md5(table_id.cast("string")), 1, 4), 16, 10).cast("long")
    ranked = F.array_sort(F.array(*[F.struct(F.md5(F.concat_ws(":", table_id.cast("string"), F.lit(c))).alias("h"), F.lit(c).alias("c")) for c in columns]))
    return F.array_join(F.array_sort(F.transform(F.slice(ranked, F.lit(1), (digit % most + 1).cast("int")), lambda x: x["c"])), ",")


def with_keys(results: DataFrame, key: Column) -> DataFrame:
    return results.where(F.col("key_id") == key)
