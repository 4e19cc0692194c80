"""Measures and ablations."""

from __future__ import annotations

from pyspark.sql import functions as F

from layoutpilot.catalogue import base
from layoutpilot.catalogue.lifecycle import USER
from layoutpilot.config import DEFAULT
from layoutpilot.evaluate import measures as M
from layoutpilot.functions.columns import combined_sigma, prune_rate, query_signature
from layoutpilot.functions.vectorised import cosine_of, r2_of, walked_leaf
from layoutpilot.operators import benefit, gates, layouts, lifecycle, replay
from layoutpilot.registry import both, load, query
from layoutpilot.workloads import trace as T

RES = base.sql(*base.VERIFIED)
REP = base.sql(base.SQL_LAYOUTS, base.SQL_STATS, base.SQL_REPLAY)
BEST = RES + ", best AS (SELECT * FROM results QUALIFY row_number() OVER (PARTITION BY table_id ORDER BY verified DESC, length(key_id), key_id) = 1)"


@query("prune_rate", REP + " SELECT layout_id, pred, round(p, 9) AS p FROM replayed")
def _prune(spark, sf):
    r = base.replayed(spark, sf)
    return r.select("layout_id", "pred", F.round(prune_rate(F.col("pruned"), F.col("files") - F.col("pruned")), 9).alias("p"))


def _change(spark, sf):
    r = base.replayed(spark, sf)
    return M.prune_change(r.where("layout_id = 'stored'").select("pred", "p"), r.where("layout_id = 'l_partkey,l_shipdate'").select("pred", "p"), ["pred"])


CHANGE = REP + ", change AS (SELECT a.pred, b.p - a.p AS change FROM replayed a JOIN replayed b USING (pred) WHERE a.layout_id = 'stored' AND b.layout_id = 'l_partkey,l_shipdate')"


@query("prune_change", CHANGE + " SELECT table_id, round(sum(n * change) / sum(n), 6) AS change FROM change JOIN fleet USING (pred) GROUP BY table_id")
def _prune_change(spark, sf):
    return base.fleet(spark, sf).join(_change(spark, sf), "pred").groupBy("table_id").agg(F.round(F.sum(F.col("n") * F.col("change")) / F.sum("n"), 6).alias("change"))


@query("change_histogram", CHANGE + ", t AS (SELECT table_id, sum(n * change) / sum(n) AS change FROM change JOIN fleet USING (pred) GROUP BY table_id) SELECT CAST(floor(change / 0.05) + 1 AS INTEGER) AS bin, count(*) AS n FROM t GROUP BY 1")
def _histogram(spark, sf):
    t = base.fleet(spark, sf).join(_change(spark, sf), "pred").groupBy("table_id").agg((F.sum(F.col("n") * F.col("change")) / F.sum("n")).alias("change"))
    return M.histogram(t, F.col("change"), 0.0, 1.0, 20)


@query("change_by_day", CHANGE + " SELECT date_diff('day', DATE '2024-01-01', CAST(scan_ts AS DATE)) AS day, round(avg(change), 6) AS change FROM scans JOIN change USING (pred) GROUP BY 1")
def _by_day(spark, sf):
    daily = T.folded(base.scans(spark, sf).withColumn("day", F.datediff(F.to_date("scan_ts"), F.lit("2024-01-01").cast("date")).cast("long")), "day")
    return daily.join(_change(spark, sf), "pred").groupBy("day").agg(F.round(F.sum(F.col("n") * F.col("change")) / F.sum("n"), 6).alias("change"))


def _scored(spark, sf):
    sig = base.sigmas(spark, sf).groupBy("pred").agg(F.min("sigma").alias("sigma"))
    return base.preds(spark, sf).select("pred", "w").join(sig, "pred").join(base.replayed(spark, sf), "pred")


PCT = base.sql(*base.VERIFIED[:4]) + " SELECT layout_id, round(sum(w * p) / sum(w * {most}), 6) AS pct FROM preds JOIN (SELECT pred, min(sigma) AS sigma FROM sigmas GROUP BY pred) USING (pred) JOIN replayed USING (pred) GROUP BY layout_id"


@query("pct_of_max", PCT.format(most="(1 - sigma)"))
def _pct(spark, sf):
    return M.pct_of_max(_scored(spark, sf), "layout_id").select("layout_id", F.round("pct", 6).alias("pct"))


@query("pct_of_max_files", PCT.format(most="greatest(0, 1 - ceil(sigma * files) / files)"))
def _pct_files(spark, sf):
    return M.pct_of_max(_scored(spark, sf), "layout_id", files=F.col("files")).select("layout_id", F.round("pct", 6).alias("pct"))


@query("scans_saved", BEST + " SELECT table_id, key_id, round(verified - base, 6) AS saved FROM best")
def _saved(spark, sf):
    return M.best_keys(base.fleet_results(spark, sf)).select("table_id", "key_id", F.round(F.col("verified") - F.col("base"), 6).alias("saved"))


def _user(spark, sf):
    return lifecycle.with_keys(base.fleet_results(spark, sf), lifecycle.user_key(F.col("table_id"), list(base.KEYS)))


@query("saved_scatter", BEST + f" SELECT b.table_id, round(b.verified - b.base, 6) AS ours, round(u.verified - u.base, 6) AS theirs, len(string_split(u.key_id, ',')) AS user_cols FROM best b JOIN results u ON u.table_id = b.table_id AND u.key_id = {USER.replace('table_id', 'b.table_id')}")
def _scatter(spark, sf):
    ours = M.best_keys(base.fleet_results(spark, sf)).select("table_id", F.round(F.col("verified") - F.col("base"), 6).alias("ours"))
    return ours.join(_user(spark, sf).select("table_id", F.round(F.col("verified") - F.col("base"), 6).alias("theirs"), F.size(F.split("key_id", ",")).cast("long").alias("user_cols")), "table_id")


@query("win_tie_loss", BEST + f" SELECT CASE WHEN b.verified > u.verified + 0.01 * b.total THEN 'better' WHEN b.verified < u.verified - 0.01 * b.total THEN 'worse' ELSE 'same' END AS outcome, count(*) AS n FROM best b JOIN results u ON u.table_id = b.table_id AND u.key_id = {USER.replace('table_id', 'b.table_id')} GROUP BY 1")
def _wtl(spark, sf):
    return M.win_tie_loss(M.best_keys(base.fleet_results(spark, sf)), _user(spark, sf)).groupBy("outcome").agg(F.count("*").alias("n"))


@query("win_tie_loss_wide")
def _wtl_wide(spark, sf):
    """The advisor's choice (enumerated keys of up to two columns, the best K by estimate, verified) against user keys of one
    to four columns, whose layouts are built and replayed too. Rows-only."""
    ours, theirs = wide_choices(spark, sf)
    return M.win_tie_loss(ours, theirs).groupBy("outcome").agg(F.count("*").alias("n"))


def top_keys(spark, sf):
    """(table_id, key_id): the best K of each member's enumerated keys, by estimate."""

    def make():
        folded, sigmas = base.fleet(spark, sf), base.sigmas(spark, sf)
        keys = benefit.enumerate_keys(benefit.benefit_single(folded, sigmas, "table_id"), "table_id", max_cols=DEFAULT.max_cols, pool=DEFAULT.pool)
        est = benefit.benefit_keys(folded, sigmas, keys, "table_id").withColumn("est_adj", F.col("est"))
        return gates.select_batch(est).select("table_id", "key_id")

    return base.kept(spark, sf, "top_keys", make)


def layout_stats(spark, sf, key_ids):
    """Statistics of the value trees of many keys: one bounded sample for all trees, one pass over the table for all layouts."""
    sample = layouts.bounded_sample(load(spark, sf, "lineitem"), list(T.FILTER_COLUMNS), base.TIE)
    trees = {k: layouts.build_tree(sample, k.split(","), 64, 4) for k in key_ids}
    return layouts.stats_of_trees(load(spark, sf, "lineitem"), {k: walked_leaf(t, k.split(",")) for k, t in trees.items()}, base.columns(), T.FILTER_COLUMNS)


def wide_choices(spark, sf):
    """(ours, theirs): table_id, key_id, verified, total of the advisor's choice and of the user's key, per fleet member."""
    folded, top = base.fleet(spark, sf), top_keys(spark, sf)
    user = folded.select("table_id").distinct().withColumn("key_id", lifecycle.user_columns(F.col("table_id"), list(T.FILTER_COLUMNS)))
    names = [k for (k,) in sorted(top.select("key_id").union(user.select("key_id")).distinct().collect())]  # keys of five columns: 30 at most
    replayed = replay.replay(base.preds(spark, sf), layout_stats(spark, sf, names).persist())
    verified = replay.verified_benefit(folded, replayed, "table_id").withColumnRenamed("layout_id", "key_id").join(folded.groupBy("table_id").agg(F.sum("w").alias("total")), "table_id").persist()
    return M.best_keys(verified.join(top, ["table_id", "key_id"])), verified.join(user, ["table_id", "key_id"])


@query("compare_keys_expert", BEST + " SELECT CASE WHEN b.verified > u.verified + 0.01 * b.total THEN 'better' WHEN b.verified < u.verified - 0.01 * b.total THEN 'worse' ELSE 'same' END AS outcome, count(*) AS n FROM best b JOIN results u ON u.table_id = b.table_id AND u.key_id = 'l_shipdate' GROUP BY 1")
def _expert(spark, sf):
    r = base.fleet_results(spark, sf)
    return M.win_tie_loss(M.best_keys(r), r.where("key_id = 'l_shipdate'")).groupBy("outcome").agg(F.count("*").alias("n"))


PAIRED = base.sql(*base.VERIFIED[:6]) + ", pairs AS (SELECT key_id, pred, p AS observed, 1 - s AS predicted FROM combined JOIN replayed r USING (pred) WHERE r.layout_id = key_id)"


def _paired(spark, sf):
    packed = base.sigmas(spark, sf).groupBy("pred").agg(F.collect_list(F.struct("path", "sigma")).alias("s"))
    keys = spark.createDataFrame([(k, k.split(",")) for k in base.KEYS], "key_id string, key array<string>")
    own = F.transform(F.filter("s", lambda x: F.array_contains("key", x["path"])), lambda x: x["sigma"])
    est = packed.crossJoin(F.broadcast(keys)).withColumn("own", own).where(F.size("own") > 0).select("key_id", "pred", (1 - combined_sigma(F.col("own"))).alias("predicted"))
    return est.join(base.replayed(spark, sf).select(F.col("layout_id").alias("key_id"), "pred", F.col("p").alias("observed")), ["key_id", "pred"])


@query("r2_identity", PAIRED + " SELECT key_id, round(1 - sum((observed - predicted) ** 2) / (sum(observed * observed) - sum(observed) * sum(observed) / count(*)), 6) AS r2 FROM pairs GROUP BY key_id")
def _r2(spark, sf):
    return _paired(spark, sf).groupBy("key_id").agg(F.round(M.r2_identity(F.col("observed"), F.col("predicted")), 6).alias("r2"))


@query("r2_identity_udaf", PAIRED + " SELECT key_id, round(1 - sum((observed - predicted) ** 2) / (sum(observed * observed) - sum(observed) * sum(observed) / count(*)), 6) AS r2 FROM pairs GROUP BY key_id")
def _r2_udaf(spark, sf):
    return _paired(spark, sf).groupBy("key_id").agg(r2_of("observed", "predicted").alias("r2")).withColumn("r2", F.round("r2", 6))


@query("rank_swaps", RES + " SELECT a.table_id, CAST(sum(CASE WHEN sign(a.est - b.est) * sign(a.verified - b.verified) < 0 THEN 1 ELSE 0 END) AS BIGINT) AS swaps, count(*) AS pairs FROM results a JOIN results b ON a.table_id = b.table_id AND a.key_id < b.key_id GROUP BY a.table_id")
def _swaps(spark, sf):
    return M.rank_swaps(base.fleet_results(spark, sf))


@query("k_curve_ranked", RES + ", o AS (SELECT table_id, row_number() OVER w AS k, max(greatest(0, verified - base)) OVER (PARTITION BY table_id ORDER BY round(est, 6) DESC, length(key_id), key_id ROWS UNBOUNDED PRECEDING) AS g FROM results WINDOW w AS (PARTITION BY table_id ORDER BY round(est, 6) DESC, length(key_id), key_id)) SELECT CAST(k AS INTEGER) AS k, round(sum(g), 6) AS benefit FROM o GROUP BY k")
def _k_ranked(spark, sf):
    return M.k_curve(base.fleet_results(spark, sf), 6).select("k", F.round("benefit", 6).alias("benefit"))


@query("k_curve_unranked", RES + ", o AS (SELECT table_id, greatest(0, verified - base) AS g, row_number() OVER (PARTITION BY table_id ORDER BY greatest(0, verified - base) DESC, key_id) AS i FROM results), c(i, k, chance) AS (VALUES (1, 1, 0.25), (2, 1, 0.25), (3, 1, 0.25), (4, 1, 0.25), (1, 2, 3 / 6.0), (2, 2, 2 / 6.0), (3, 2, 1 / 6.0), (1, 3, 3 / 4.0), (2, 3, 1 / 4.0), (1, 4, 1.0)) SELECT CAST(k AS INTEGER) AS k, round(sum(g * CAST(chance AS DOUBLE)), 4) AS benefit FROM o JOIN c USING (i) GROUP BY k")
def _k_unranked(spark, sf):
    return M.k_curve(base.fleet_results(spark, sf), 4, "none").select("k", F.round("benefit", 4).alias("benefit"))


@query("cost_benefit", BEST + " SELECT count(*) AS changed, CAST(40 * count(*) AS DOUBLE) AS cost, round(sum(verified - base), 6) AS benefit, round(40 * count(*) / sum(verified - base), 6) AS ratio FROM best WHERE verified > base")
def _cost_benefit(spark, sf):
    return M.cost_benefit(base.fleet_results(spark, sf)).select("changed", "cost", F.round("benefit", 6).alias("benefit"), F.round("ratio", 6).alias("ratio"))


STATES = BEST + ", states AS (SELECT b.table_id, all_scans >= 180 AS enough, t.est >= base + 1 AND t.est >= 1.1 * base AS scheduled, verified - base > 50 AS changed FROM best b JOIN (SELECT table_id, max(est) AS est FROM results GROUP BY table_id) t ON t.table_id = b.table_id)"


def _states(spark, sf):
    """Fleet members with what let them pass each stage (changed: a gain of over 50 scans)."""
    r = base.fleet_results(spark, sf)
    passed = gates.passing(r.withColumn("est_adj", F.col("est")), F.lit(0)).select("table_id").distinct().withColumn("p", F.lit(True))
    s = M.best_keys(r).join(passed, "table_id", "left")
    return s.select("table_id", (F.col("all_scans") >= 180).alias("enough"), F.coalesce("p", F.lit(False)).alias("scheduled"), (F.col("verified") - F.col("base") > 50).alias("changed"))


@query("funnel", STATES + " SELECT 1 AS place, 'monitored' AS stage, count(*) AS n FROM states UNION ALL SELECT 2, 'enough scans', count(*) FILTER (enough) FROM states UNION ALL SELECT 3, 'scheduled', count(*) FILTER (enough AND scheduled) FROM states UNION ALL SELECT 4, 'changed', count(*) FILTER (enough AND scheduled AND changed) FROM states")
def _funnel(spark, sf):
    return M.funnel(_states(spark, sf))


@query("rejection_share", STATES + " SELECT round(count(*) FILTER (enough AND scheduled AND NOT changed) / CAST(count(*) AS DOUBLE), 6) AS of_all, round(count(*) FILTER (enough AND scheduled AND NOT changed) / CAST(nullif(count(*) FILTER (enough AND scheduled), 0) AS DOUBLE), 6) AS of_scheduled FROM states")
def _rejected(spark, sf):
    return M.rejection_share(_states(spark, sf)).select(F.round("of_all", 6).alias("of_all"), F.round("of_scheduled", 6).alias("of_scheduled"))


@query("adoption", "WITH t AS (SELECT user_id, min(CAST(ts AS DATE)) AS created, user_id % 8 = 0 AS managed FROM events GROUP BY user_id), d AS (SELECT created, count(*) AS n, count(*) FILTER (managed) AS m FROM t GROUP BY created) SELECT created, round(sum(m) OVER w / CAST(sum(n) OVER w AS DOUBLE), 6) AS share FROM d WINDOW w AS (ORDER BY created ROWS UNBOUNDED PRECEDING)")
def _adoption(spark, sf):
    t = load(spark, sf, "events").groupBy("user_id").agg(F.min(F.to_date("ts")).alias("created")).withColumn("managed", F.col("user_id") % 8 == 0)
    return M.adoption(t).select("created", F.round("share", 6).alias("share"))


WEEKS = T.cte("preds") + ", c AS (SELECT table_id, date_diff('day', DATE '2024-01-01', CAST(scan_ts AS DATE)) // 7 AS week, pred, count(*) AS n FROM scans GROUP BY 1, 2, 3), t AS (SELECT * FROM c QUALIFY row_number() OVER (PARTITION BY table_id, week ORDER BY n DESC, pred) <= 50), b AS (SELECT coalesce(x.table_id, y.table_id) AS table_id, coalesce(x.week, y.week - 1) AS week, x.n, y.n AS m FROM t x FULL JOIN t y ON x.table_id = y.table_id AND x.week = y.week - 1 AND x.pred = y.pred) SELECT table_id, week, round(sum(coalesce(n, 0) * coalesce(m, 0)) / sqrt(sum(n * n) * sum(m * m)), 6) AS cosine FROM b GROUP BY 1, 2 HAVING sum(n) IS NOT NULL AND sum(m) IS NOT NULL"


@query("weekly_similarity", WEEKS)
def _weekly(spark, sf):
    week = F.floor(F.datediff(F.to_date("scan_ts"), F.lit("2024-01-01").cast("date")) / 7).cast("long")
    sig = F.array_join(F.array_sort(F.transform("atoms", T.atom_text)), " & ")
    return M.weekly_similarity(base.scans(spark, sf), sig, week).select("table_id", "week", F.round("cosine", 6).alias("cosine"))


@query("weekly_similarity_drift")
def _weekly_drift(spark, sf):
    """Under drift, by template: rows-only; tests see the similarity fall at the change. By the grouped-aggregate function."""
    week = F.floor(F.datediff(F.to_date("scan_ts"), F.lit("2024-01-01").cast("date")) / 7).cast("long")
    c = T.trace(spark, sf, drift=True).groupBy(week.alias("week"), "template").agg(F.count("*").cast("double").alias("n"))
    after = c.select((F.col("week") - 1).alias("week"), "template", F.col("n").alias("m"))
    return c.join(after, ["week", "template"]).groupBy("week").agg(cosine_of("n", "m").alias("cosine"))


SIGNED = "SELECT 'SELECT a FROM t WHERE x = ' || CAST(event_id AS VARCHAR) || ' AND y IN (''' || event_type || ''', ''q'')  LIMIT 5' AS q FROM events"


@query("query_signature", f"SELECT md5('select a from t where x = ? and y in (?) limit ?') AS sig, count(*) AS n FROM ({SIGNED})")
def _signature(spark, sf):
    q = load(spark, sf, "events").select(F.concat(F.lit("SELECT a FROM t WHERE x = "), F.col("event_id"), F.lit(" AND y IN ('"), F.col("event_type"), F.lit("', 'q')  LIMIT 5")).alias("q"))
    return q.groupBy(query_signature(F.col("q")).alias("sig")).agg(F.count("*").alias("n"))


both("changes_histogram", "WITH w AS (SELECT user_id % 50 AS table_id, CAST(date_part('day', ts) AS INT) AS day, event_type, count(*) AS n FROM {events} GROUP BY user_id % 50, CAST(date_part('day', ts) AS INT), event_type), t AS (SELECT table_id, day, event_type, row_number() OVER (PARTITION BY table_id, day ORDER BY n DESC, event_type) AS r FROM w), l AS (SELECT table_id, day, event_type, lag(event_type) OVER (PARTITION BY table_id ORDER BY day) AS before FROM t WHERE r = 1), c AS (SELECT table_id, sum(CASE WHEN event_type <> before THEN 1 ELSE 0 END) AS changes FROM l GROUP BY table_id) SELECT CAST(changes AS BIGINT) AS changes, count(*) AS tables FROM c GROUP BY changes")

#: Losses of members (users of ``events``): columns of the user's key, columns filtered on, and how far the key came.
CASES = "SELECT user_id AS table_id, 1 + user_id % 3 AS user_cols, count(DISTINCT CAST(date_part('day', ts) AS INT)) % 9 AS filter_cols, sum(CASE WHEN event_type = 'purchase' THEN 1 ELSE 0 END) % 2 = 0 AS in_verified, sum(CASE WHEN event_type = 'signup' THEN 1 ELSE 0 END) % 2 = 0 AS in_singles FROM {events} GROUP BY user_id"


@query("loss_causes", f"SELECT table_id, CASE WHEN user_cols > 2 THEN 'more columns' WHEN filter_cols >= 6 AND NOT in_verified THEN 'crowded out' WHEN filter_cols <= 2 AND NOT in_singles THEN 'column missed' WHEN in_singles AND NOT in_verified THEN 'pair missed' ELSE 'other' END AS cause FROM ({CASES.format(events='events')})")
def _causes(spark, sf):
    cases = spark.sql(CASES, events=load(spark, sf, "events"))
    return cases.select("table_id", M.loss_cause(*[F.col(c) for c in ("user_cols", "filter_cols", "in_verified", "in_singles")]).alias("cause"))


@query("scans_p90", T.cte("preds") + ", t AS (SELECT table_id, sum(n) AS n FROM fleet GROUP BY table_id) SELECT round(quantile_cont(n, 0.9), 6) AS p90 FROM t")
def _p90(spark, sf):
    t = base.fleet(spark, sf).groupBy("table_id").agg(F.sum("n").alias("n"))
    return t.agg(F.round(F.percentile("n", 0.9), 6).alias("p90"))


#: A decision log of three runs: stage, seconds, sampled bytes.
COSTS = "(VALUES ('candidates', 2.5, 0), ('verify', 60.0, 1000000), ('verify', 30.0, 500000), ('commit', 1.5, 0)) AS t(stage, seconds, bytes)"


@query("stage_costs", f"SELECT stage, CAST(sum(seconds) AS DOUBLE) AS seconds, CAST(sum(bytes) AS BIGINT) AS bytes FROM {COSTS} GROUP BY stage")
def _stage_costs(spark, sf):
    return M.stage_costs(spark.sql(f"SELECT stage, CAST(seconds AS DOUBLE) AS seconds, CAST(bytes AS BIGINT) AS bytes FROM {COSTS}"))


RUNS = "(VALUES ('h', 'ours', 10.0), ('h', 'ours', 11.0), ('h', 'ours', 12.0), ('h', 'expert', 10.0), ('h', 'expert', 12.0), ('h', 'expert', 11.2)) AS t(suite, layout, seconds)"


@query("runtime_delta", f"SELECT suite, round(avg(CAST(seconds AS DOUBLE)) FILTER (layout = 'ours') / avg(CAST(seconds AS DOUBLE)) FILTER (layout = 'expert') - 1, 6) AS delta FROM {RUNS} GROUP BY suite")
def _runtime(spark, sf):
    return M.runtime_delta(spark.sql(f"SELECT suite, layout, CAST(seconds AS DOUBLE) AS seconds FROM {RUNS}")).select("suite", F.round("delta", 6).alias("delta"))


@query("intelligence_cost")
def _intelligence(spark, sf):
    """Seconds of each stage of one run on this table, measured. Rows-only."""
    import time

    from layoutpilot.operators import layouts, replay

    took = []
    for stage, work in (
        ("window", lambda: base.preds(spark, sf).count()),
        ("selectivity", lambda: base.sigmas(spark, sf).count()),
        ("candidates", lambda: base.estimates(spark, sf).count()),
        ("sample and tree", lambda: len(layouts.build_tree(layouts.bounded_sample(load(spark, sf, "lineitem"), ["l_shipdate", "l_partkey"], base.TIE, 20_000), ["l_shipdate", "l_partkey"], 64))),
        ("replay", lambda: replay.replay(base.preds(spark, sf), base.stats_of(spark, sf, "stored")).count()),
    ):
        began = time.perf_counter()
        work()
        took.append((stage, time.perf_counter() - began))
    return spark.createDataFrame(took, "stage string, seconds double")


@query("loss_analysis")
def _loss_analysis(spark, sf):
    """The fleet members that a user key of one to four columns serves better than the advisor's choice, by cause: how many columns
    the user's key has, how many columns the member filters on, and how far the key came (candidate, verified). Rows-only."""
    ours, theirs = wide_choices(spark, sf)
    folded = base.fleet(spark, sf)
    own = F.explode(F.array_distinct(F.transform(F.filter("atoms", lambda a: a["op"] != "opaque"), lambda a: a["path"])))
    filters = folded.select("table_id", own.alias("path")).groupBy("table_id").agg(F.count_distinct("path").alias("filter_cols"))
    often = benefit.frequent_columns(folded, "table_id").groupBy("table_id").agg(F.collect_set("path").alias("often"))
    lost = M.win_tie_loss(ours, theirs).where("outcome = 'worse'").select("table_id").join(theirs.select("table_id", "key_id"), "table_id")
    top = top_keys(spark, sf).select("table_id", "key_id", F.lit(True).alias("seen"))
    lost = lost.join(filters, "table_id").join(often, "table_id", "left").join(top, ["table_id", "key_id"], "left")
    parts = F.split("key_id", ",")
    cause = M.loss_cause(F.size(parts), F.col("filter_cols"), F.coalesce("seen", F.lit(False)), F.forall(parts, lambda c: F.array_contains("often", c)))
    return lost.groupBy(cause.alias("cause")).agg(F.count("*").alias("n"))


@query("raised_ceiling")
def _raised_ceiling(spark, sf):
    """The whole trace as one table with keys of up to one, two, three and four columns: the best six by estimate are verified.
    Rows-only."""
    preds, sigmas = base.preds(spark, sf), base.sigmas(spark, sf)
    keys = benefit.enumerate_keys(benefit.benefit_single(preds, sigmas), max_cols=4, pool=DEFAULT.pool)
    est = benefit.benefit_keys(preds, sigmas, keys)
    ranked = sorted(est.collect(), key=lambda r: (-r.est, r.key_id.count(","), r.key_id))  # 30 keys of five columns
    top = {m: [r for r in ranked if r.key_id.count(",") < m][: DEFAULT.top_k] for m in (1, 2, 3, 4)}
    names = sorted({r.key_id for rows in top.values() for r in rows})
    verified = {r.layout_id: r.verified for r in replay.verified_benefit(preds, replay.replay(preds, layout_stats(spark, sf, names))).collect()}
    rows = []
    for m, own in top.items():
        best = max(own, key=lambda r: (verified[r.key_id], -r.key_id.count(","), r.key_id))
        rows.append((m, best.key_id, best.est, verified[best.key_id]))
    return spark.createDataFrame(rows, "max_cols int, key_id string, est double, verified double")


#: Members of a fleet of unlike tables: every table's scans fall to five members, half to the first, a quarter to the next and so on;
#: sizes go by the member's hash from 16 MiB to 1 GiB.
LEVEL = "CASE WHEN {id} % 2 <> 0 THEN 0 WHEN {id} % 4 <> 0 THEN 1 WHEN {id} % 8 <> 0 THEN 2 WHEN {id} % 16 <> 0 THEN 3 ELSE 4 END"
MIB = 1024 * 1024
VARIED = base.sql(*base.VERIFIED[:-1], f"varied AS (SELECT table_id * 5 + {LEVEL.format(id='scan_id')} AS table_id, pred, count(*) AS n, sum(col_proj) AS w FROM scans GROUP BY 1, 2)", base.SQL_RESULTS.replace("fleet", "varied")) + f""", best AS (SELECT * FROM results QUALIFY row_number() OVER (PARTITION BY table_id ORDER BY verified DESC, length(key_id), key_id) = 1),
members AS (SELECT b.table_id, 16 * {MIB} * (1 + CAST('0x' || substr(md5(CAST(b.table_id AS VARCHAR)), 1, 4) AS BIGINT) % 64) AS bytes, all_scans >= {DEFAULT.min_scans} AS enough, t.est >= base + 1 AND t.est >= {DEFAULT.theta} * base AS scheduled, verified - base > {DEFAULT.rewrite_reads} AS changed
  FROM best b JOIN (SELECT table_id, max(est) AS est FROM results GROUP BY table_id) t ON t.table_id = b.table_id),
states AS (SELECT * FROM members WHERE bytes > {DEFAULT.trivial_bytes})"""


def varied_states(spark, sf):
    """Members over the size floor with what lets them pass: enough scans, both bars on the estimate, and a verified gain over the
    cost of one rewrite. All bars are those of the configuration."""
    scans = base.scans(spark, sf).withColumn("table_id", F.col("table_id") * 5 + F.expr(LEVEL.format(id="scan_id")))
    r = base.results_of(spark, sf, T.folded(scans, "table_id")).persist()
    passed = gates.passing(r.withColumn("est_adj", F.col("est")), F.lit(0)).select("table_id").distinct().withColumn("p", F.lit(True))
    size = (F.conv(F.substring(F.md5(F.col("table_id").cast("string")), 1, 4), 16, 10).cast("long") % 64 + 1) * (16 * MIB)
    s = gates.large_enough(M.best_keys(r).withColumn("table_bytes", size)).join(passed, "table_id", "left")
    s = gates.enough_scans(s.withColumnRenamed("n_scans", "served").withColumnRenamed("all_scans", "n_scans"))
    return s.select("table_id", "enough", F.coalesce("p", F.lit(False)).alias("scheduled"), (F.col("verified") - F.col("base") > DEFAULT.rewrite_reads).alias("changed"))


@query("funnel_varied", VARIED + " SELECT 1 AS place, 'monitored' AS stage, count(*) AS n FROM states UNION ALL SELECT 2, 'enough scans', count(*) FILTER (enough) FROM states UNION ALL SELECT 3, 'scheduled', count(*) FILTER (enough AND scheduled) FROM states UNION ALL SELECT 4, 'changed', count(*) FILTER (enough AND scheduled AND changed) FROM states")
def _funnel_varied(spark, sf):
    return M.funnel(varied_states(spark, sf))


@query("rejection_varied", VARIED + " SELECT round(count(*) FILTER (enough AND scheduled AND NOT changed) / CAST(count(*) AS DOUBLE), 6) AS of_all, round(count(*) FILTER (enough AND scheduled AND NOT changed) / CAST(nullif(count(*) FILTER (enough AND scheduled), 0) AS DOUBLE), 6) AS of_scheduled FROM states")
def _rejected_varied(spark, sf):
    return M.rejection_share(varied_states(spark, sf)).select(F.round("of_all", 6).alias("of_all"), F.round("of_scheduled", 6).alias("of_scheduled"))
