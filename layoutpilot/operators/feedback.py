"""Feedback of verified results into later estimates."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from layoutpilot.config import DEFAULT
from layoutpilot.functions.columns import adjusted, correction


def record(results: DataFrame, bound: float = DEFAULT.delta_bound) -> DataFrame:
    """Every verified key (est, verified, n_scans) with its correction; the best of a table is flagged as chosen."""
    order = Window.partitionBy("table_id").orderBy(F.desc("verified"), "key_id")
    delta = correction(F.col("verified"), F.col("est"), F.col("n_scans"), bound)
    return results.withColumns({"delta": delta, "chosen": F.row_number().over(order) == 1})


def active_corrections(log: DataFrame, policy: str = "latest", half_life_days: float = 14.0) -> DataFrame:
    """One correction per table and key: the newest, the mean, or a mean that fades with age."""
    if policy == "latest":
        return log.groupBy("table_id", "key_id").agg(F.max_by("delta", "run_ts").alias("delta"))
    if policy == "mean":
        return log.groupBy("table_id", "key_id").agg(F.avg("delta").alias("delta"))
    newest = Window.partitionBy("table_id", "key_id")
    age = F.datediff(F.max("run_ts").over(newest), F.col("run_ts"))
    aged = log.withColumn("f", F.pow(F.lit(0.5), age / half_life_days))
    return aged.groupBy("table_id", "key_id").agg((F.sum(F.col("delta") * F.col("f")) / F.sum("f")).alias("delta"))


def rerank(candidates: DataFrame, corrections: DataFrame) -> DataFrame:
    """Candidates with est_adj = est + delta times the scans they serve now; no correction counts as none."""
    out = candidates.join(corrections, ["table_id", "key_id"], "left")
    return out.withColumn("est_adj", adjusted(F.col("est"), F.col("delta"), F.col("n_scans")))


def drop_renamed(corrections: DataFrame, schema_events: DataFrame) -> DataFrame:
    """Corrections without those of keys that name a changed column."""
    gone = schema_events.select("table_id", F.col("path").alias("gone"))
    named = corrections.withColumn("gone", F.explode(F.split("key_id", ","))).join(gone, ["table_id", "gone"], "left_semi")
    return corrections.join(named.select("table_id", "key_id").distinct(), ["table_id", "key_id"], "left_anti")
