"""Accuracy, cost, coverage and drift measures: one or two aggregations over the engine's tables each."""

from __future__ import annotations

from math import comb

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from layoutpilot.config import DEFAULT


def r2_identity(observed: Column, predicted: Column) -> Column:
    """R squared against the line of equality: null without variance, negative when worse than the mean."""
    spread = F.sum(observed * observed) - F.sum(observed) * F.sum(observed) / F.count(observed)
    return F.when(spread > 0, F.lit(1.0) - F.sum((observed - predicted) * (observed - predicted)) / spread)


def prune_change(before: DataFrame, after: DataFrame, on: list[str]) -> DataFrame:
    return before.withColumnRenamed("p", "p_before").join(after.withColumnRenamed("p", "p_after"), on).withColumn("change", F.col("p_after") - F.col("p_before"))


def histogram(df: DataFrame, value: Column, lo: float, hi: float, bins: int = 20) -> DataFrame:
    return df.groupBy(F.width_bucket(value, F.lit(lo), F.lit(hi), F.lit(bins)).cast("int").alias("bin")).agg(F.count("*").alias("n"))


def pct_of_max(scored: DataFrame, *by: str, files: Column | None = None) -> DataFrame:
    """Pruned share over the most that selectivity allows (p, sigma, w); with ``files``, over what whole files allow."""
    most = 1 - F.col("sigma") if files is None else F.greatest(F.lit(0.0), 1 - F.ceil(F.col("sigma") * files) / files)
    return scored.groupBy(*by).agg((F.sum(F.col("w") * F.col("p")) / F.sum(F.col("w") * most)).alias("pct"))


def best_keys(results: DataFrame) -> DataFrame:
    """Each table's best verified key."""
    order = Window.partitionBy("table_id").orderBy(F.desc("verified"), F.length("key_id"), "key_id")
    return results.withColumn("r", F.row_number().over(order)).where("r = 1").drop("r")


def win_tie_loss(ours: DataFrame, theirs: DataFrame, tol: float = 0.01) -> DataFrame:
    """(table_id, verified, total) against (table_id, verified): better, same or worse by a share of all that is read."""
    both = ours.select("table_id", F.col("verified").alias("a"), "total").join(theirs.select("table_id", F.col("verified").alias("b")), "table_id")
    edge = F.col("total") * tol
    return both.withColumn("outcome", F.when(F.col("a") > F.col("b") + edge, "better").when(F.col("a") < F.col("b") - edge, "worse").otherwise("same"))


def rank_swaps(results: DataFrame) -> DataFrame:
    """Pairs of keys of a table that estimate and verification order differently."""
    a, b = results.alias("a"), results.alias("b")
    pairs = a.join(b, (F.col("a.table_id") == F.col("b.table_id")) & (F.col("a.key_id") < F.col("b.key_id")))
    swapped = F.signum(F.col("a.est") - F.col("b.est")) * F.signum(F.col("a.verified") - F.col("b.verified")) < 0
    return pairs.groupBy(F.col("a.table_id").alias("table_id")).agg(F.sum(F.when(swapped, 1).otherwise(0)).alias("swaps"), F.count("*").alias("pairs"))


def k_curve(results: DataFrame, k_max: int, order: str = "rank") -> DataFrame:
    """Fleet benefit when the first K keys of each table are verified: by estimate, or the exact mean over all K-subsets."""
    gain = F.greatest(F.lit(0.0), F.col("verified") - F.col("base"))
    if order == "rank":
        w = Window.partitionBy("table_id").orderBy(F.desc(F.round("est", 6)), F.length("key_id"), "key_id")
        best = results.withColumns({"k": F.row_number().over(w), "g": F.max(gain).over(w.rowsBetween(Window.unboundedPreceding, 0))})
        return best.where(F.col("k") <= k_max).groupBy("k").agg(F.sum("g").alias("benefit"))
    w = Window.partitionBy("table_id").orderBy(gain.desc(), "key_id")
    placed = results.select("table_id", gain.alias("g"), F.row_number().over(w).alias("i"), F.count("*").over(Window.partitionBy("table_id")).alias("m"))
    ways = {(m, i, k): comb(m - i, k - 1) / comb(m, k) for m in range(1, DEFAULT.pool * (DEFAULT.pool + 1) // 2 + 1) for k in range(1, min(m, k_max) + 1) for i in range(1, m - k + 2)}
    chance = placed.sparkSession.createDataFrame([(m, i, k, c) for (m, i, k), c in ways.items()], "m long, i int, k int, chance double")
    return placed.join(F.broadcast(chance), ["m", "i"]).groupBy("k").agg(F.sum(F.col("g") * F.col("chance")).alias("benefit"))


def cost_benefit(results: DataFrame, reads: float = DEFAULT.rewrite_reads) -> DataFrame:
    """Rewriting cost of the changed tables over the scans they save."""
    gain = F.col("verified") - F.col("base")
    return best_keys(results).where(gain > 0).agg(F.count("*").alias("changed"), (F.count("*") * reads).alias("cost"), F.sum(gain).alias("benefit")).withColumn("ratio", F.col("cost") / F.col("benefit"))


def funnel(states: DataFrame) -> DataFrame:
    """Tables at each stage (columns enough, scheduled, changed), as stage and n."""
    n = lambda c: F.sum(F.when(c, 1).otherwise(0))
    row = states.agg(F.count("*").alias("all"), n(F.col("enough")).alias("a"), n(F.col("enough") & F.col("scheduled")).alias("b"), n(F.col("enough") & F.col("scheduled") & F.col("changed")).alias("c"))
    return row.selectExpr("stack(4, 1, 'monitored', all, 2, 'enough scans', a, 3, 'scheduled', b, 4, 'changed', c) AS (place, stage, n)")


def rejection_share(states: DataFrame) -> DataFrame:
    scheduled = F.col("enough") & F.col("scheduled")
    return states.agg((F.sum(F.when(scheduled & ~F.col("changed"), 1).otherwise(0)) / F.count("*")).alias("of_all"), F.try_divide(F.sum(F.when(scheduled & ~F.col("changed"), 1).otherwise(0)), F.sum(F.when(scheduled, 1).otherwise(0))).alias("of_scheduled"))


def adoption(tables: DataFrame) -> DataFrame:
    """Running share of managed tables among all clustered ones (created, managed)."""
    daily = tables.groupBy("created").agg(F.count("*").alias("n"), F.sum(F.when(F.col("managed"), 1).otherwise(0)).alias("m"))
    upto = Window.orderBy("created").rowsBetween(Window.unboundedPreceding, 0)  # one row a day
    return daily.select("created", (F.sum("m").over(upto) / F.sum("n").over(upto)).alias("share"))


def weekly_similarity(scans: DataFrame, signature: Column, week: Column, top: int = 50) -> DataFrame:
    """Cosine of the counts of the most frequent signatures in adjacent weeks, per table."""
    counts = scans.groupBy("table_id", week.alias("week"), signature.alias("sig")).agg(F.count("*").alias("n"))
    order = Window.partitionBy("table_id", "week").orderBy(F.desc("n"), "sig")
    counts = counts.withColumn("r", F.row_number().over(order)).where(F.col("r") <= top).drop("r")
    after = counts.select("table_id", (F.col("week") - 1).alias("week"), "sig", F.col("n").alias("m"))
    both = counts.join(after, ["table_id", "week", "sig"], "full_outer").groupBy("table_id", "week")
    out = both.agg(F.sum(F.coalesce("n", F.lit(0)) * F.coalesce("m", F.lit(0))).alias("ab"), F.sum(F.col("n") * F.col("n")).alias("aa"), F.sum(F.col("m") * F.col("m")).alias("bb"))
    return out.where("aa IS NOT NULL AND bb IS NOT NULL").select("table_id", "week", (F.col("ab") / F.sqrt(F.col("aa") * F.col("bb"))).alias("cosine"))


def loss_cause(user_cols: Column, filter_cols: Column, in_verified: Column, in_singles: Column, max_cols: int = DEFAULT.max_cols) -> Column:
    """Why a user's key won: it has more columns than proposed, was crowded out, a column was not considered, or only the pair was not."""
    return (
        F.when(user_cols > max_cols, "more columns")
        .when((filter_cols >= 6) & ~in_verified, "crowded out")
        .when((filter_cols <= 2) & ~in_singles, "column missed")
        .when(in_singles & ~in_verified, "pair missed")
        .otherwise("other")
    )


def stage_costs(log: DataFrame) -> DataFrame:
    return log.groupBy("stage").agg(F.sum("seconds").alias("seconds"), F.sum("bytes").alias("bytes"))


def runtime_delta(runs: DataFrame) -> DataFrame:
    """Relative difference of mean run times of two layouts per query set (suite, layout, seconds)."""
    mean = runs.groupBy("suite").pivot("layout", ["ours", "expert"]).agg(F.avg("seconds"))
    return mean.select("suite", (F.col("ours") / F.col("expert") - 1).alias("delta"))
