"""Stage 6 and the table's life: costs, gaps, write intensity, epochs and layouts."""

from __future__ import annotations

from pyspark.sql import functions as F

from layoutpilot.catalogue import base
from layoutpilot.functions import columns as C
from layoutpilot.operators import layouts, lifecycle, replay
from layoutpilot.operators.telemetry import write_log
from layoutpilot.registry import load, query
from layoutpilot.workloads import trace as T

RES = base.sql(*base.VERIFIED)


@query("write_cost", "SELECT CAST(k AS BIGINT) AS k, round(CAST(40 AS DOUBLE) * k / 10, 6) AS cost FROM (SELECT unnest(range(0, 11)) AS k)")
def _write_cost(spark, sf):
    return spark.range(11).select(F.col("id").alias("k"), F.round(C.write_cost(F.col("id") / 10), 6).alias("cost"))


@query("net_benefit", RES + " SELECT table_id, key_id, round(verified - base - 40, 6) AS net FROM results")
def _net(spark, sf):
    r = base.fleet_results(spark, sf)
    return r.select("table_id", "key_id", F.round(F.col("verified") - F.col("base") - C.write_cost(F.lit(1.0)), 6).alias("net"))


@query("write_intensity", "WITH " + T.SQL_TRACE + ", w AS (SELECT user_id % 50 AS table_id, 200 * count(*) AS b FROM events GROUP BY 1), s AS (SELECT table_id, count(*) FILTER (NOT (template = 'error' AND k % 2 <> 0)) AS n FROM trace GROUP BY 1) SELECT table_id, round(b / CAST(50000 AS DOUBLE) / n, 9) AS intensity FROM w JOIN s USING (table_id)")
def _intensity(spark, sf):
    return _rates(spark, sf).select("table_id", F.round("intensity", 9).alias("intensity"))


def _rates(spark, sf):
    writes = write_log(load(spark, sf, "events")).groupBy("table_id").agg(F.sum("bytes_written").alias("bytes_written"))
    sizes = writes.select("table_id", F.lit(50_000).alias("table_bytes"))
    return lifecycle.write_rates(base.scans(spark, sf), writes, sizes)


@query("write_gate", "WITH " + T.SQL_TRACE + ", w AS (SELECT user_id % 50 AS table_id, 200 * count(*) AS b FROM events GROUP BY 1), s AS (SELECT table_id, count(*) FILTER (NOT (template = 'error' AND k % 2 <> 0)) AS n FROM trace GROUP BY 1), i AS (SELECT table_id, b / CAST(50000 AS DOUBLE) / n AS x FROM w JOIN s USING (table_id)) SELECT table_id, CASE WHEN x > 0.005 THEN 'suspend' WHEN x < 0.00445 THEN 'resume' ELSE 'keep' END AS action FROM i")
def _gate(spark, sf):
    return lifecycle.write_gate(_rates(spark, sf), 0.005, 0.00445).select("table_id", "action")


#: Epochs of one table: the first third in stored order, the next on l_shipdate, the newest on the pair.
EPOCH = "CASE WHEN scan_share < 0.33 THEN 'stored' WHEN scan_share < 0.66 THEN 'l_shipdate' ELSE 'l_partkey,l_shipdate' END"
SHARES = {"stored": 0.33, "l_shipdate": 0.33, "l_partkey,l_shipdate": 0.34}


@query("benefit_gap", base.sql(base.SQL_LAYOUTS, base.SQL_STATS, base.SQL_REPLAY) + ", v AS (SELECT layout_id, sum(w * p) AS b FROM preds JOIN replayed USING (pred) GROUP BY layout_id) SELECT round(max(b) FILTER (layout_id = 'l_partkey,l_shipdate') - sum(CASE layout_id WHEN 'stored' THEN 0.33 * b WHEN 'l_shipdate' THEN 0.33 * b WHEN 'l_partkey,l_shipdate' THEN 0.34 * b ELSE 0 END), 6) AS gap, CAST(26.4 AS DOUBLE) AS cost FROM v")
def _gap(spark, sf):
    v = replay.verified_benefit(base.preds(spark, sf), base.replayed(spark, sf))
    mix = spark.createDataFrame(list(SHARES.items()), "layout_id string, share double")
    return lifecycle.benefit_gap(v, mix, "l_partkey,l_shipdate").select(F.round("gap", 6).alias("gap"), F.round("cost", 6).alias("cost"))


@query("epochs_incremental", "SELECT CAST(CASE WHEN ts < TIMESTAMP '2024-01-11' THEN 0 WHEN ts < TIMESTAMP '2024-01-21' THEN 1 ELSE 2 END AS BIGINT) AS epoch, count(*) AS rows_in, min(event_id) AS first, max(event_id) AS last FROM events GROUP BY 1")
def _epochs(spark, sf):
    """New rows go under the newest key of their day; older epochs stay as they are."""
    keys = spark.sql("SELECT * FROM (VALUES (0L, TIMESTAMP_NTZ '2024-01-01 00:00:00'), (1L, TIMESTAMP_NTZ '2024-01-11 00:00:00'), (2L, TIMESTAMP_NTZ '2024-01-21 00:00:00')) AS t(epoch, since)")
    e = lifecycle.epoch_of(load(spark, sf, "events"), keys, "ts")
    return e.groupBy("epoch").agg(F.count("*").alias("rows_in"), F.min("event_id").alias("first"), F.max("event_id").alias("last"))


@query("simulate_days")
def _simulate(spark, sf):
    """Day by day under drift: the key in place, what was proposed and whether it changed. Rows-only; tests hold its behaviour."""
    from layoutpilot.plans.loop import simulate

    return simulate(spark, sf)


LAYOUT_SQL = "SELECT file_id, count(*) AS rows_in, min(l_partkey) AS pk_lo, max(l_partkey) AS pk_hi FROM ({inner}) GROUP BY file_id"
_ORDER = ", ".join(base.TIE)
_RANDOM = "md5(concat_ws('-', " + ", ".join(f"CAST(floor({c}) AS BIGINT)" for c in base.TIE) + "))"
_Z = "".join(f" + (((z0 >> {b}) & 1) << {2 * b}) + (((z1 >> {b}) & 1) << {2 * b + 1})" for b in range(6))
INNER = {
    "arrival": "SELECT l_partkey, CAST((row_number() OVER () - 1) // 1000 AS BIGINT) AS file_id FROM lineitem",
    "random": f"SELECT l_partkey, CAST(ntile(64) OVER (ORDER BY {_RANDOM}, {_ORDER}) - 1 AS BIGINT) AS file_id FROM lineitem",
    "range": f"SELECT l_partkey, CAST(ntile(64) OVER (ORDER BY l_partkey, {_ORDER}) - 1 AS BIGINT) AS file_id FROM lineitem",
    "directory": "SELECT l_partkey, CAST(year(l_shipdate) AS BIGINT) AS file_id FROM lineitem",
    "zorder": f"SELECT l_partkey, CAST(ntile(64) OVER (ORDER BY 0{_Z}, {_ORDER}) - 1 AS BIGINT) AS file_id FROM (SELECT *, ntile(64) OVER (ORDER BY l_shipdate, {_ORDER}) - 1 AS z0, ntile(64) OVER (ORDER BY l_partkey, {_ORDER}) - 1 AS z1 FROM lineitem)",
}


def _layout(name):
    @query(f"layout_{name}", LAYOUT_SQL.format(inner=INNER[name]))
    def run(spark, sf):
        t = load(spark, sf, "lineitem")
        rows = {
            "arrival": lambda: layouts.arrival(t),
            "random": lambda: layouts.at_random(t, base.TIE),
            "range": lambda: layouts.by_range(t, "l_partkey", base.TIE),
            "directory": lambda: t.withColumn("file_id", F.year("l_shipdate").cast("long")),
            "zorder": lambda: layouts.z_order(t, ["l_shipdate", "l_partkey"], base.TIE),
        }[name]()
        return rows.groupBy("file_id").agg(F.count("*").alias("rows_in"), F.min("l_partkey").alias("pk_lo"), F.max("l_partkey").alias("pk_hi"))


for _n in INNER:
    _layout(_n)


@query("layout_expert", RES + " SELECT table_id, round(verified, 6) AS verified FROM results WHERE key_id = 'l_shipdate'")
def _expert(spark, sf):
    return lifecycle.with_keys(base.fleet_results(spark, sf), F.lit("l_shipdate")).select("table_id", F.round("verified", 6).alias("verified"))


USER = "CASE CAST('0x' || substr(md5(CAST(table_id AS VARCHAR)), 1, 4) AS BIGINT) % 4 WHEN 0 THEN 'l_shipdate' WHEN 1 THEN 'l_partkey' WHEN 2 THEN 'l_quantity' ELSE 'l_partkey,l_shipdate' END"


@query("layout_user", RES + f" SELECT table_id, key_id, round(verified, 6) AS verified FROM results WHERE key_id = {USER}")
def _user(spark, sf):
    return lifecycle.with_keys(base.fleet_results(spark, sf), lifecycle.user_key(F.col("table_id"), list(base.KEYS))).select("table_id", "key_id", F.round("verified", 6).alias("verified"))
