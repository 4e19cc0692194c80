"""Estimated benefit of keys, in full-table scans saved: frequency filter, enumeration, scores and baselines."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from layoutpilot.config import DEFAULT
from layoutpilot.functions.columns import combined_sigma, prune_rate


def frequent_columns(preds: DataFrame, *by: str, min_share: float = DEFAULT.min_share, min_scans: int = DEFAULT.min_scans_per_column) -> DataFrame:
    """Columns with a prunable atom in enough of the folded scans (by..., pred, atoms, n): by..., path, n_scans, share."""
    paths = F.array_distinct(F.transform(F.filter("atoms", lambda a: a["op"] != "opaque"), lambda a: a["path"]))
    whole = preds.groupBy(*by).agg(F.sum("n").alias("all_scans"))
    per = preds.select(*by, "n", F.explode(paths).alias("path")).groupBy(*by, "path").agg(F.sum("n").alias("n_scans"))
    joined = per.join(whole, list(by)) if by else per.crossJoin(F.broadcast(whole))
    return joined.withColumn("share", F.col("n_scans") / F.col("all_scans")).where((F.col("share") >= min_share) & (F.col("n_scans") >= min_scans)).drop("all_scans")


def benefit_single(preds: DataFrame, sigmas: DataFrame, *by: str) -> DataFrame:
    """Sum over scans of (1 - sigma) times the projected share, for each column."""
    scored = preds.select(*by, "pred", "w", "n").join(sigmas, "pred")
    return scored.groupBy(*by, "path").agg(F.sum(F.col("w") * (1 - F.col("sigma"))).alias("est"), F.sum("n").alias("n_scans"))


def enumerate_keys(ranked: DataFrame, *by: str, max_cols: int = DEFAULT.max_cols, pool: int = DEFAULT.pool) -> DataFrame:
    """All non-empty sets of up to ``max_cols`` of the best ``pool`` columns (by..., path, est): by..., key (sorted names), key_id."""
    order = Window.partitionBy(*by).orderBy(F.desc("est"), "path")
    best = ranked.withColumn("r", F.row_number().over(order)).where(F.col("r") <= pool).select(*by, "path")
    keys = level = best.select(*by, F.array("path").alias("key"))
    for _ in range(max_cols - 1):
        wider = level.join(best, list(by)) if by else level.crossJoin(best)
        level = wider.where(F.col("path") > F.element_at("key", -1)).select(*by, F.concat("key", F.array("path")).alias("key"))
        keys = keys.unionByName(level)
    return keys.withColumn("key_id", F.array_join("key", ","))


def benefit_keys(preds: DataFrame, sigmas: DataFrame, keys: DataFrame, *by: str) -> DataFrame:
    """Benefit of each key (by..., key, key_id): a scan counts if it has a prunable atom on a column of the key."""
    packed = sigmas.groupBy("pred").agg(F.collect_list(F.struct("path", "sigma")).alias("s"))
    scored = preds.select(*by, "pred", "w", "n").join(packed, "pred")
    crossed = scored.join(keys, list(by)) if by else scored.crossJoin(F.broadcast(keys))
    own = F.transform(F.filter("s", lambda x: F.array_contains("key", x["path"])), lambda x: x["sigma"])
    crossed = crossed.withColumn("own", own)
    value = F.when(F.size("own") > 0, F.col("w") * (1 - combined_sigma(F.col("own")))).otherwise(F.lit(0.0))
    return crossed.groupBy(*by, "key_id").agg(F.sum(value).alias("est"), F.sum(F.when(F.size("own") > 0, F.col("n")).otherwise(0)).alias("n_scans"))


def baseline_observed(scans: DataFrame, *by: str) -> DataFrame:
    """What the layout in place saved: sum of the pruned share of files times the projected share (by..., pruned, read, w)."""
    return scans.groupBy(*by).agg(F.sum(prune_rate(F.col("pruned"), F.col("read")) * F.col("w")).alias("base"))


def baseline(states: DataFrame, from_key: DataFrame, observed: DataFrame) -> DataFrame:
    """Per table: the current key's estimate where it has a key, else what was observed. States: table_id, key_id (null: none)."""
    own = states.join(from_key.withColumnRenamed("est", "key_base"), ["table_id", "key_id"], "left").join(observed, "table_id", "left")
    return own.select("table_id", "key_id", F.coalesce(F.when(F.col("key_id").isNotNull(), F.col("key_base")), "base", F.lit(0.0)).alias("base"))
