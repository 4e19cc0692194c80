"""Stages 2 to 4: selectivity, benefit, candidates, baselines, feedback and gates."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from layoutpilot.catalogue import base
from layoutpilot.functions import columns as C
from layoutpilot.operators import benefit, feedback, gates, selectivity
from layoutpilot.registry import load, query
from layoutpilot.workloads import trace as T

SIG = T.cte("sigmas")


@query("sigma_exact", SIG + " SELECT pred, path, round(sigma, 9) AS sigma FROM sigmas")
def _sigma_exact(spark, sf):
    return base.sigmas(spark, sf).select("pred", "path", F.round("sigma", 9).alias("sigma"))


@query(
    "column_stats",
    SIG + " SELECT path, CAST(sum(c) AS BIGINT) AS row_count, CAST(sum(CASE WHEN v_l IS NULL AND v_d IS NULL AND v_s IS NULL THEN c ELSE 0 END) AS BIGINT) AS null_count, count(*) AS ndv, min(v_l) AS lo_l, max(v_l) AS hi_l, min(v_d) AS lo_d, max(v_d) AS hi_d, min(v_s) AS lo_s, max(v_s) AS hi_s FROM counts GROUP BY path",
)
def _column_stats(spark, sf):
    return selectivity.column_stats(base.counts(spark, sf)).select("path", "row_count", "null_count", "ndv", "lo_l", "hi_l", "lo_d", "hi_d", "lo_s", "hi_s")


def _atoms(spark, sf):
    return base.preds(spark, sf).select("pred", F.explode("atoms").alias("a")).select("pred", "a.*")


@query(
    "sigma_stats",
    SIG + """, st AS (SELECT path, count(*) AS ndv, min(v_l) AS ml, max(v_l) AS xl, min(v_d) AS md, max(v_d) AS xd FROM counts GROUP BY path)
SELECT pred, path, round(greatest(0, least(1, CASE WHEN lo_s = hi_s OR lo_l = hi_l THEN CAST(1 AS DOUBLE) / ndv WHEN type_class = 'l' THEN greatest(least(hi_l, xl) - greatest(lo_l, ml), 0) / CAST(xl - ml + 1 AS DOUBLE)
  ELSE greatest(least(hi_d, xd) - md, 0) / (xd - md) END)), 9) AS sigma FROM pred_atoms JOIN st USING (path) WHERE op = 'range'""",
)
def _sigma_stats(spark, sf):
    st = selectivity.column_stats(base.counts(spark, sf))
    st = st.select("path", *[F.col(c).alias(f"s_{c}") for c in st.columns if c != "path"])
    joined = _atoms(spark, sf).where("op = 'range'").join(F.broadcast(st), "path")
    return joined.select("pred", "path", F.round(selectivity.sigma_stats(F.col, lambda n: F.col(f"s_{n}")), 9).alias("sigma"))


@query("sigma_default", T.cte("preds") + " SELECT pred, path, CAST(CASE WHEN op <> 'range' THEN 1.0 WHEN lo_s = hi_s OR lo_l = hi_l THEN 0.05 WHEN lo_l IS NOT NULL THEN 0.15 ELSE 0.33 END AS DOUBLE) AS sigma FROM pred_atoms")
def _sigma_default(spark, sf):
    return _atoms(spark, sf).select("pred", "path", selectivity.sigma_default(F.col).alias("sigma"))


@query("sigma_hist")
def _sigma_hist(spark, sf):
    """Rows-only: bins come from approximate quantiles; tests hold the error against exact counts."""
    edges = selectivity.bin_edges(load(spark, sf, "lineitem"), {p: c for p, c in base.columns().items() if T.FILTER_COLUMNS[p] != "s"})
    atoms = _atoms(spark, sf).where("op = 'range' AND type_class <> 's'").join(F.broadcast(edges), "path")
    lo, hi = F.coalesce(F.col("lo_l").cast("double"), "lo_d"), F.coalesce(F.col("hi_l").cast("double"), "hi_d")
    return atoms.select("pred", "path", selectivity.sigma_hist(lo, hi, F.col("edges")).alias("sigma"))


@query("sigma_or_clause", SIG + " SELECT pred, round(1 - exp(sum(ln(greatest(1 - sigma, 1e-300)))), 6) AS sigma FROM sigmas GROUP BY pred")
def _sigma_or(spark, sf):
    s = base.sigmas(spark, sf).groupBy("pred").agg(F.sort_array(F.collect_list("sigma")).alias("s"))
    return s.select("pred", F.round(C.or_sigma(F.col("s")), 6).alias("sigma"))


@query("combined_sigma", SIG + " SELECT pred, round(CASE WHEN count(*) = 1 THEN min(sigma) ELSE min(sigma) * sqrt(max(sigma)) END, 9) AS sigma FROM sigmas GROUP BY pred")
def _combined(spark, sf):
    s = base.sigmas(spark, sf).groupBy("pred").agg(F.collect_list("sigma").alias("s"))
    return s.select("pred", F.round(C.combined_sigma(F.col("s")), 9).alias("sigma"))


@query("freq_columns", T.cte("preds") + ", a AS (SELECT path, sum(n) AS n_scans FROM preds JOIN (SELECT DISTINCT pred, path FROM pred_atoms WHERE op <> 'opaque') USING (pred) GROUP BY path) SELECT path, CAST(n_scans AS BIGINT) AS n_scans, round(n_scans / (SELECT sum(n) FROM preds), 9) AS share FROM a WHERE n_scans >= 3 AND n_scans >= 0.05 * (SELECT sum(n) FROM preds)")
def _freq(spark, sf):
    return benefit.frequent_columns(base.preds(spark, sf)).select("path", "n_scans", F.round("share", 9).alias("share"))


SINGLE = "single AS (SELECT path, sum(w * (1 - sigma)) AS est, CAST(sum(n) AS BIGINT) AS n_scans FROM preds JOIN sigmas USING (pred) GROUP BY path)"


@query("benefit_single", T.cte("sigmas", SINGLE) + " SELECT path, round(est, 6) AS est, n_scans FROM single")
def _single(spark, sf):
    return benefit.benefit_single(base.preds(spark, sf), base.sigmas(spark, sf)).select("path", F.round("est", 6).alias("est"), "n_scans")


def _sets(m: int) -> str:
    names = [f"p{i}.path" for i in range(m)]
    joins = "".join(f" JOIN single p{i} ON p{i}.path > p{i - 1}.path" for i in range(1, m))
    return f"SELECT {' || chr(44) || '.join(names)} AS key_id FROM single p0{joins}"


for _m in (1, 2, 3, 4):

    @query(f"enumerate_keys_m{_m}", T.cte("sigmas", SINGLE) + " " + " UNION ALL ".join(_sets(i) for i in range(1, _m + 1)))
    def _enumerate(spark, sf, m=_m):
        ranked = benefit.benefit_single(base.preds(spark, sf), base.sigmas(spark, sf))
        return benefit.enumerate_keys(ranked, max_cols=m).select("key_id")


PAIRS = """pairs AS (SELECT a.path AS a, b.path AS b FROM single a JOIN single b ON b.path > a.path UNION ALL SELECT path, NULL FROM single),
cs AS (SELECT a, b, pred, CASE WHEN count(*) = 1 THEN min(sigma) ELSE min(sigma) * sqrt(max(sigma)) END AS s FROM pairs JOIN sigmas ON path = a OR path = b GROUP BY a, b, pred),
scored AS (SELECT concat_ws(',', a, b) AS key_id, sum(w * (1 - s)) AS est, CAST(sum(n) AS BIGINT) AS n_scans FROM cs JOIN preds USING (pred) GROUP BY a, b)"""


def _scored(spark, sf):
    preds, sig = base.preds(spark, sf), base.sigmas(spark, sf)
    return benefit.benefit_keys(preds, sig, benefit.enumerate_keys(benefit.benefit_single(preds, sig)))


@query("benefit_pairs", T.cte("sigmas", SINGLE, PAIRS) + " SELECT key_id, round(est, 6) AS est, n_scans FROM scored")
def _pairs(spark, sf):
    return _scored(spark, sf).select("key_id", F.round("est", 6).alias("est"), "n_scans")


@query("benefit_ranked", T.cte("sigmas", SINGLE, PAIRS) + " SELECT key_id, round(est, 6) AS est, CAST(row_number() OVER (ORDER BY est DESC, key_id) AS INTEGER) AS rank FROM scored")
def _ranked(spark, sf):
    order = Window.orderBy(F.desc("est"), "key_id")  # tens of candidates
    return _scored(spark, sf).select("key_id", F.round("est", 6).alias("est"), F.row_number().over(order).alias("rank"))


@query("baseline_from_key", T.cte("sigmas", base.SQL_KEYS, base.SQL_COMBINED) + " SELECT table_id, round(sum(w * (1 - s)), 6) AS base FROM fleet JOIN combined USING (pred) WHERE key_id = 'l_shipdate' GROUP BY table_id")
def _from_key(spark, sf):
    return base.estimates(spark, sf, "table_id").where("key_id = 'l_shipdate' AND n_scans > 0").select("table_id", F.round("est", 6).alias("base"))


STORED = base.sql(base.SQL_LAYOUTS, base.SQL_STATS, base.SQL_REPLAY)


@query("baseline_observed", STORED + " SELECT table_id, round(sum(w * pruned / CAST(files AS DOUBLE)), 6) AS base FROM fleet JOIN replayed USING (pred) WHERE layout_id = 'stored' GROUP BY table_id")
def _observed(spark, sf):
    r = base.replayed(spark, sf).where("layout_id = 'stored'").select("pred", "pruned", (F.col("files") - F.col("pruned")).alias("read"))
    return benefit.baseline_observed(base.fleet(spark, sf).join(r, "pred"), "table_id").select("table_id", F.round("base", 6).alias("base"))


@query("baseline_dispatch", base.sql(*base.VERIFIED) + " SELECT table_id, CASE WHEN table_id % 2 = 0 THEN key_id END AS key_id, round(CASE WHEN table_id % 2 = 0 THEN est ELSE base END, 6) AS base FROM results WHERE key_id = 'l_shipdate'")
def _dispatch(spark, sf):
    r = base.fleet_results(spark, sf)
    states = r.select("table_id").distinct().withColumn("key_id", F.when(F.col("table_id") % 2 == 0, F.lit("l_shipdate")))
    out = benefit.baseline(states, r.select("table_id", "key_id", "est"), r.select("table_id", "base").distinct())
    return out.select("table_id", "key_id", F.round("base", 6).alias("base"))


@query(
    "baseline_events_natural",
    """WITH f AS (SELECT event_id, CAST(ts AS DATE) AS day, ntile(64) OVER (ORDER BY event_id) AS file_id FROM events), s AS (SELECT file_id, min(day) AS lo, max(day) AS hi FROM f GROUP BY file_id),
d AS (SELECT DISTINCT day FROM f) SELECT day, CAST(sum(CASE WHEN hi < day OR lo > day THEN 1 ELSE 0 END) AS BIGINT) AS pruned, count(*) AS files FROM d, s GROUP BY day""",
)
def _natural(spark, sf):
    f = load(spark, sf, "events").select("event_id", F.to_date("ts").alias("day")).withColumn("file_id", F.ntile(64).over(Window.orderBy("event_id")))
    s = f.groupBy("file_id").agg(F.min("day").alias("lo"), F.max("day").alias("hi"))
    skip = (F.col("hi") < F.col("day")) | (F.col("lo") > F.col("day"))
    return f.select("day").distinct().crossJoin(F.broadcast(s)).groupBy("day").agg(F.sum(F.when(skip, 1).otherwise(0)).alias("pruned"), F.count("*").alias("files"))


RES = base.sql(*base.VERIFIED)


@query("feedback_delta", RES + " SELECT table_id, key_id, round(greatest(-1, least(1, CASE WHEN n_scans = 0 THEN 0 ELSE (verified - est) / n_scans END)), 6) AS delta FROM results")
def _delta(spark, sf):
    return feedback.record(base.fleet_results(spark, sf)).select("table_id", "key_id", F.round("delta", 6).alias("delta"))


#: A log of checks from ``events``: one event is one check of a key (its kind) on a table, numbered in place of a time.
LOG = "SELECT user_id % 50 AS table_id, event_id AS run_ts, event_type AS key_id, 2 * (value - floor(value)) - 1 AS delta FROM {events} WHERE value IS NOT NULL"


@query("feedback_latest", f"SELECT table_id, key_id, arg_max(delta, run_ts) AS delta FROM ({LOG.format(events='events')}) GROUP BY table_id, key_id")
def _latest(spark, sf):
    return feedback.active_corrections(spark.sql(LOG, events=load(spark, sf, "events")))


@query(
    "feedback_rerank",
    RES + ", d AS (SELECT table_id, key_id, est, n_scans, greatest(-1, least(1, CASE WHEN n_scans = 0 THEN 0 ELSE (verified - est) / n_scans END)) AS delta FROM results) SELECT table_id, key_id, round(est + delta * n_scans, 6) AS est_adj, CAST(row_number() OVER (PARTITION BY table_id ORDER BY round(est + delta * n_scans, 6) DESC, length(key_id) - length(replace(key_id, ',', '')), key_id) AS INTEGER) AS rank FROM d",
)
def _rerank(spark, sf):
    r = base.fleet_results(spark, sf)
    out = feedback.rerank(r.select("table_id", "key_id", "est", "n_scans"), feedback.record(r).select("table_id", "key_id", "delta"))
    return gates.ranked(out.withColumn("est_adj", F.round("est_adj", 6))).select("table_id", "key_id", "est_adj", "rank")


@query("feedback_damping", RES + ", d AS (SELECT *, greatest(-1, least(1, CASE WHEN n_scans = 0 THEN 0 ELSE (verified - est) / n_scans END)) AS delta FROM results) SELECT table_id, key_id, est >= base + 1 AS before, est + delta * n_scans >= base + 1 AS after FROM d")
def _damping(spark, sf):
    """Which keys pass the first bar before and after correction."""
    r = feedback.rerank(base.fleet_results(spark, sf), feedback.record(base.fleet_results(spark, sf)).select("table_id", "key_id", "delta"))
    bar = lambda c: C.passes_growth(F.col(c), F.col("base"), F.lit(0))
    return r.select("table_id", "key_id", bar("est").alias("before"), bar("est_adj").alias("after"))


for _mode in ("literal", "floored"):
    _bar = "power(2, n) - 1" if _mode == "literal" else "greatest(1, power(2, n) - 1)"

    @query(f"gate_growth_{_mode}", RES + f" SELECT table_id, key_id, CAST(n AS BIGINT) AS n, est >= base + {_bar} AS passes FROM results, (SELECT unnest(range(0, 8)) AS n)")
    def _growth(spark, sf, mode=_mode):
        r = base.fleet_results(spark, sf).crossJoin(spark.range(8).withColumnRenamed("id", "n"))
        return r.select("table_id", "key_id", "n", C.passes_growth(F.col("est"), F.col("base"), F.col("n"), mode=mode).alias("passes"))


@query("gate_margin", RES + " SELECT table_id, key_id, est >= CAST(1.1 AS DOUBLE) * base AS passes FROM results")
def _margin(spark, sf):
    return base.fleet_results(spark, sf).select("table_id", "key_id", C.passes_margin(F.col("est"), F.col("base")).alias("passes"))


@query("gate_margin_headroom", RES + " SELECT table_id, key_id, round(1 + (CAST(1.1 AS DOUBLE) - 1) * least(1, base / total), 6) AS theta FROM results")
def _headroom(spark, sf):
    return base.fleet_results(spark, sf).select("table_id", "key_id", F.round(C.margin(F.col("base"), F.col("total")), 6).alias("theta"))


TOP = RES + ", o AS (SELECT table_id, key_id, row_number() OVER (PARTITION BY table_id ORDER BY {order}) AS r FROM results WHERE est >= base + 1 AND est >= CAST(1.1 AS DOUBLE) * base) SELECT table_id, key_id, CAST(r AS INTEGER) AS rank FROM o WHERE r <= {k}"
BY_EST = "round(est, 6) DESC, length(key_id) - length(replace(key_id, ',', '')), key_id"
for _name, _k, _order, _sql in (("select_top6", 6, "rank", BY_EST), ("select_top1", 1, "rank", BY_EST), ("select_unordered", 2, "hash", "md5(key_id)")):

    @query(_name, TOP.format(order=_sql, k=_k))
    def _select(spark, sf, k=_k, order=_order):
        c = base.fleet_results(spark, sf).withColumn("est_adj", F.round("est", 6))
        return gates.select_batch(gates.passing(c, F.lit(0)), k, order).select("table_id", "key_id", "rank")


@query("first_look", RES + " SELECT DISTINCT table_id FROM results WHERE table_id % 5 <> 0 AND table_id NOT IN (SELECT table_id FROM results WHERE est >= base + 1 AND est >= CAST(1.1 AS DOUBLE) * base)")
def _first_look(spark, sf):
    r = base.fleet_results(spark, sf).withColumn("est_adj", F.col("est"))
    seen = r.where("table_id % 5 = 0").select("table_id").distinct()
    return gates.first_look(r.select("table_id").distinct(), gates.passing(r, F.lit(0)), seen)


@query("enough_scans", T.cte("preds") + " SELECT table_id, CAST(sum(n) AS BIGINT) AS n_scans, sum(n) >= 180 AS enough FROM fleet GROUP BY table_id")
def _enough(spark, sf):
    return gates.enough_scans(base.fleet(spark, sf).groupBy("table_id").agg(F.sum("n").alias("n_scans")), 180)
