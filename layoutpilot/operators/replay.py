"""Replay of recorded predicates against file statistics, and what follows from it."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from layoutpilot.functions.columns import may_match
from layoutpilot.functions.vectorised import pruned_by_bounds
from layoutpilot.operators.selectivity import checked_small


def replay(preds: DataFrame, stats: DataFrame) -> DataFrame:
    """(layout_id, pred, pruned, files, p): files no atom of which lets a clause match are pruned.

    Atoms are the small side; clauses are disjunctions, the predicate their conjunction. Clauses with an atom that no
    statistics speak about (opaque, unknown column) match everywhere.
    """
    atoms = preds.select("pred", F.explode("atoms").alias("a")).select("pred", "a.*").distinct()
    atoms = atoms.select("pred", "path", *[F.col(c).alias(f"a_{c}") for c in atoms.columns if c not in ("pred", "path")])
    known = stats.select("path").distinct().withColumn("known", F.lit(True))
    atoms = atoms.join(F.broadcast(known), "path", "left")
    loose = atoms.where(F.col("known").isNull() | (F.col("a_op") == "opaque")).select("pred", "a_clause_no").distinct()
    tight = atoms.join(loose, ["pred", "a_clause_no"], "left_anti").drop("known")
    # files are dealt out before atoms multiply them, so neither of the next two sums shuffles files times atoms
    tasks = max(2 * stats.sparkSession.sparkContext.defaultParallelism, int(stats.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    joined = stats.repartition(tasks, "layout_id", "file_id").join(checked_small(tight), "path")
    verdict = may_match(lambda n: F.col(f"a_{n}"), F.col)
    clauses = joined.groupBy("layout_id", "file_id", "pred", "a_clause_no").agg(F.bool_or(verdict).alias("m"))
    files = clauses.groupBy("layout_id", "file_id", "pred").agg(F.bool_and("m").alias("m"))
    hit = files.groupBy("layout_id", "pred").agg(F.sum(F.when(F.col("m"), 0).otherwise(1)).alias("pruned"))
    totals = stats.groupBy("layout_id").agg(F.countDistinct("file_id").alias("files"))
    every = totals.crossJoin(F.broadcast(preds.select("pred").distinct()))
    out = every.join(hit, ["layout_id", "pred"], "left").withColumn("pruned", F.coalesce("pruned", F.lit(0)))
    return out.withColumn("p", F.col("pruned") / F.col("files"))


def replay_ranges(preds: DataFrame, stats: DataFrame) -> DataFrame:
    """The same for predicates that are one long range: bounds sorted once for each layout, then counted by binary search.

    Pruned files are those whose upper bound is below the range or whose lower bound is above it; (S + L) log L work.
    """
    single = preds.where((F.size("atoms") == 1) & (F.col("atoms")[0]["op"] == "range") & (F.col("atoms")[0]["type_class"] == "l"))
    single = single.select("pred", F.col("atoms")[0].alias("a")).select("pred", F.col("a.path").alias("path"), "a.lo_l", "a.hi_l", "a.lo_incl", "a.hi_incl")
    bounds = stats.where("type_class = 'l' and row_count > null_count").groupBy("layout_id", "path").agg(F.sort_array(F.collect_list("hi_l")).alias("highs"), F.sort_array(F.collect_list("lo_l")).alias("lows"), F.count("*").alias("files"))
    joined = bounds.join(checked_small(single), "path")

    got = joined.select("layout_id", "pred", pruned_by_bounds("highs", "lows", "lo_l", "hi_l", "lo_incl", "hi_incl").alias("pruned"), "files")
    return got.withColumn("p", F.col("pruned") / F.col("files"))


def verified_benefit(preds: DataFrame, replayed: DataFrame, *by: str) -> DataFrame:
    """Sum over scans of the pruned share times the projected share, for each layout."""
    return preds.select(*by, "pred", "w").join(replayed, "pred").groupBy(*by, "layout_id").agg(F.sum(F.col("w") * F.col("p")).alias("verified"))


def pick_winner(verified: DataFrame, base_layout: str, *by: str) -> DataFrame:
    """The best layout per table and whether it beats the one in place."""
    order = Window.partitionBy(*by).orderBy(F.desc("verified"), F.length("layout_id"), "layout_id")
    best = verified.where(F.col("layout_id") != base_layout).withColumn("r", F.row_number().over(order)).where("r = 1").drop("r")
    base = verified.where(F.col("layout_id") == base_layout).select(*by, F.col("verified").alias("base"))
    out = best.join(base, list(by), "left") if by else best.crossJoin(F.broadcast(base))
    return out.withColumn("commit", F.col("verified") > F.coalesce("base", F.lit(0.0)))
