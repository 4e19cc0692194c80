"""Gates before verification, and the choice of what a verification job checks."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from layoutpilot.config import DEFAULT
from layoutpilot.functions.columns import passes_growth, passes_margin


def passing(candidates: DataFrame, n_changes: Column, mode: str = "floored") -> DataFrame:
    """Candidates (est_adj, base) over both bars."""
    return candidates.where(passes_growth(F.col("est_adj"), F.col("base"), n_changes, mode=mode) & passes_margin(F.col("est_adj"), F.col("base")))


def ranked(candidates: DataFrame, order: str = "rank") -> DataFrame:
    """rank per table by adjusted benefit (ties: fewer columns, then name), or in an order that ignores it ("hash")."""
    by = [F.md5("key_id")] if order == "hash" else [F.desc("est_adj"), F.size(F.split("key_id", ",")), F.col("key_id")]
    return candidates.withColumn("rank", F.row_number().over(Window.partitionBy("table_id").orderBy(*by)))


def select_batch(candidates: DataFrame, k: int = DEFAULT.top_k, order: str = "rank") -> DataFrame:
    return ranked(candidates, order).where(F.col("rank") <= k)


def first_look(tables: DataFrame, passed: DataFrame, verified_before: DataFrame) -> DataFrame:
    """Tables that get one verification although nothing passed, as none was ever verified."""
    return tables.join(passed.select("table_id").distinct(), "table_id", "left_anti").join(verified_before, "table_id", "left_anti")


def enough_scans(tables: DataFrame, least: int = DEFAULT.min_scans) -> DataFrame:
    return tables.withColumn("enough", F.col("n_scans") >= least)


def large_enough(tables: DataFrame, least: int = DEFAULT.trivial_bytes) -> DataFrame:
    return tables.where(F.col("table_bytes") > least)
