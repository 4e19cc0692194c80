"""Stage 1: telemetry."""

from __future__ import annotations

from pyspark.sql import functions as F

from layoutpilot.catalogue import base
from layoutpilot.operators import telemetry as tele
from layoutpilot.registry import load, query
from layoutpilot.workloads import trace as T


@query("scan_trace", "WITH " + T.SQL_TRACE + " SELECT scan_id, scan_ts, table_id, template, k, v, projection_no FROM trace")
def _trace(spark, sf):
    return T.scan_trace(load(spark, sf, "events"))


@query("scan_atoms", T.cte("atoms") + " SELECT scan_id, clause_no, path, type_class, op, lo_l, hi_l, hi_d, lo_s, hi_s, hi_incl FROM atoms")
def _atoms(spark, sf):
    return base.scans(spark, sf).select("scan_id", F.explode("atoms").alias("a")).select("scan_id", "a.clause_no", "a.path", "a.type_class", "a.op", "a.lo_l", "a.hi_l", "a.hi_d", "a.lo_s", "a.hi_s", "a.hi_incl")


NOW = "2024-02-05 00:00:00"


@query("scan_window_30d", "WITH " + T.SQL_TRACE + f" SELECT table_id, count(*) AS n_scans FROM trace WHERE scan_ts > TIMESTAMP '{NOW}' - INTERVAL 30 DAY AND scan_ts <= TIMESTAMP '{NOW}' GROUP BY table_id")
def _window(spark, sf):
    scans = tele.window_scans(T.scan_trace(load(spark, sf, "events")), NOW)
    return scans.groupBy("table_id").agg(F.count("*").alias("n_scans"))


@query("scan_drop_stale", "WITH " + T.SQL_TRACE + " SELECT table_id, count(*) AS n_scans FROM trace WHERE NOT (table_id = 7 AND scan_ts <= TIMESTAMP '2024-01-10') GROUP BY table_id")
def _stale(spark, sf):
    renamed = spark.sql("SELECT CAST(7 AS BIGINT) AS table_id, TIMESTAMP_NTZ '2024-01-10 00:00:00' AS event_ts, 'rename' AS kind, 'l_partkey' AS path")
    return tele.drop_stale(T.scan_trace(load(spark, sf, "events")), renamed).groupBy("table_id").agg(F.count("*").alias("n_scans"))


@query("scan_fold", T.cte("preds") + " SELECT pred, n, round(w, 6) AS w FROM preds")
def _fold(spark, sf):
    return base.preds(spark, sf).select("pred", "n", F.round("w", 6).alias("w"))


@query(
    "scan_col_proj",
    "WITH " + T.SQL_TRACE + " SELECT projection_no, count(*) AS n, CASE projection_no WHEN 0 THEN round(24 / 70.0, 6) WHEN 1 THEN round(16 / 70.0, 6) ELSE 1.0 END AS by_bytes,"
    " CASE projection_no WHEN 0 THEN round(3 / 11.0, 6) WHEN 1 THEN round(2 / 11.0, 6) ELSE 1.0 END AS by_count FROM trace GROUP BY projection_no",
)
def _col_proj(spark, sf):
    t = T.scan_trace(load(spark, sf, "events")).groupBy("projection_no").agg(F.count("*").alias("n"))
    return t.withColumns({"by_bytes": F.round(T.col_proj(F.col("projection_no")), 6), "by_count": F.round(T.col_proj(F.col("projection_no"), "count"), 6)})


@query("scan_daily_buckets", T.cte("preds") + " SELECT CAST(scan_ts AS DATE) AS day, pred, count(*) AS n, round(sum(col_proj), 6) AS w FROM scans GROUP BY 1, 2")
def _daily(spark, sf):
    scans = base.scans(spark, sf).withColumn("day", F.to_date("scan_ts"))
    return T.folded(scans, "day").select("day", "pred", "n", F.round("w", 6).alias("w"))


@query("scan_rolling_30d", "WITH " + T.SQL_TRACE + ", d AS (SELECT table_id, CAST(scan_ts AS DATE) AS day, count(*) AS n FROM trace GROUP BY 1, 2) SELECT table_id, day, CAST(sum(n) OVER (PARTITION BY table_id ORDER BY day RANGE BETWEEN INTERVAL 29 DAY PRECEDING AND CURRENT ROW) AS BIGINT) AS n_30d FROM d")
def _rolling(spark, sf):
    return tele.rolling_counts(T.scan_trace(load(spark, sf, "events")))


@query("write_log", "SELECT user_id % 50 AS table_id, CAST(ts AS DATE) AS day, 200 * count(*) AS bytes_written, count(*) AS rows_written, 'append' AS kind FROM events GROUP BY 1, 2")
def _writes(spark, sf):
    return tele.write_log(load(spark, sf, "events")).select("table_id", "day", "bytes_written", "rows_written", "kind")


@query("dynamic_atoms", "SELECT min(o_orderkey) AS lo, max(o_orderkey) AS hi, count(DISTINCT o_orderkey) AS n, CASE WHEN count(DISTINCT o_orderkey) <= 1000 THEN 'in_set' ELSE 'range' END AS op FROM orders WHERE o_orderpriority = '1-URGENT' AND o_orderdate < TIMESTAMP '1995-03-01'")
def _dynamic(spark, sf):
    build = load(spark, sf, "orders").where("o_orderpriority = '1-URGENT' AND o_orderdate < TIMESTAMP_NTZ '1995-03-01 00:00:00'")
    return tele.dynamic_atoms(build, "o_orderkey", 1000).select("lo", "hi", "n", "op")
