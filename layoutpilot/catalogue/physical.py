"""Physical tables, pruned reads, capture from plans, streams. Results that are data have the batch SQL as twin."""

from __future__ import annotations

import uuid

from pyspark.sql import functions as F

from layoutpilot.catalogue import base
from layoutpilot.operators import layouts
from layoutpilot.plans.predicates import And, Atom, Or
from layoutpilot.registry import load, query
from layoutpilot.sources.scratch import scratch
from layoutpilot.workloads import trace as T

COLS = ["l_orderkey", "l_partkey", "l_quantity", "l_shipdate"]


def _table(spark, sf, key=("l_shipdate", "l_partkey")):
    from layoutpilot.sources.manifest import ClusteredTable

    t = ClusteredTable(spark, scratch(spark, "table"))
    rows = load(spark, sf, "lineitem").select(*{*base.TIE, *T.FILTER_COLUMNS})
    t.append(layouts.kd_value(rows, list(key), base.TIE, leaves=16, sample_rows=20_000), list(key), base.columns(), T.FILTER_COLUMNS)
    return t


def _window(path, lo, hi):
    import datetime

    return Atom(path, "range", datetime.datetime.fromisoformat(lo), datetime.datetime.fromisoformat(hi), True, False)


@query("pruned_read", "SELECT l_orderkey, l_partkey, l_quantity, l_shipdate FROM lineitem WHERE (l_shipdate >= TIMESTAMP '1997-03-01' AND l_shipdate < TIMESTAMP '1997-04-01') OR (l_partkey BETWEEN 10 AND 14 AND l_quantity < 10)")
def _pruned(spark, sf):
    p = Or((_window("l_shipdate", "1997-03-01", "1997-04-01"), And((Atom("l_partkey", "range", 10, 14), Atom("l_quantity", "range", hi=10.0, hi_incl=False)))))
    return _table(spark, sf).read(p).select(*COLS)


@query("datasource_read", "SELECT l_orderkey, l_partkey, l_quantity, l_shipdate FROM lineitem WHERE l_partkey BETWEEN 5 AND 9 AND l_quantity < 20")
def _datasource(spark, sf):
    from layoutpilot.sources import datasource

    datasource.register(spark)
    t = _table(spark, sf)
    name = "spark.sql.python.filterPushdown.enabled"
    before = spark.conf.get(name, None)
    spark.conf.set(name, "true")
    try:
        df = spark.read.format("layoutpilot").option("data", t.data_paths()[0]).option("stats", t.stats_paths()[0]).load()
        out = df.where("l_partkey BETWEEN 5 AND 9 AND l_quantity < 20").select(*COLS)
        out._jdf.queryExecution().optimizedPlan()  # filters are handed over while the plan is optimised
    finally:
        spark.conf.set(name, before) if before is not None else spark.conf.unset(name)
    return out


@query("recluster_full", "SELECT count(*) AS rows_in, CAST(sum(l_partkey) AS BIGINT) AS keys, round(sum(l_quantity), 2) AS quantity FROM lineitem")
def _full(spark, sf):
    """Two epochs, then all files under the newest key; the rows stay what they were."""
    t = _table(spark, sf, ("l_shipdate",))
    rows = t.read()
    t.append(layouts.kd_value(rows, ["l_partkey"], base.TIE, leaves=8, sample_rows=20_000), ["l_partkey"], base.columns(), T.FILTER_COLUMNS, replace=True)
    return t.read().agg(F.count("*").alias("rows_in"), F.sum("l_partkey").alias("keys"), F.round(F.sum("l_quantity"), 2).alias("quantity"))


@query("cluster_incremental", "SELECT count(*) AS rows_in, CAST(sum(event_id) AS BIGINT) AS ids FROM events")
def _incremental(spark, sf):
    """New files go under the key of their day; the first epoch is not touched."""
    from layoutpilot.sources.manifest import ClusteredTable

    e = load(spark, sf, "events").select("event_id", "user_id", "value")
    cols, kinds = {"event_id": F.col("event_id"), "user_id": F.col("user_id")}, {"event_id": "l", "user_id": "l"}
    cut = e.agg((F.max("event_id") / 2).cast("long")).first()[0]
    t = ClusteredTable(spark, scratch(spark, "events"))
    t.append(layouts.kd_value(e.where(F.col("event_id") <= cut), ["event_id"], ["event_id"], leaves=8, min_rows=8), ["event_id"], cols, kinds)
    t.append(layouts.kd_value(e.where(F.col("event_id") > cut), ["user_id"], ["event_id"], leaves=8, min_rows=8), ["user_id"], cols, kinds)
    return t.read().agg(F.count("*").alias("rows_in"), F.sum("event_id").alias("ids"))


@query("footer_stats")
def _footers(spark, sf):
    from layoutpilot.sources.footers import footer_stats

    return footer_stats(spark, _table(spark, sf).files().select(F.col("file_id").alias("file_path")))


@query("verifier_accuracy")
def _accuracy(spark, sf):
    """R squared between pruning predicted by trees on sampled files and pruning of the same trees built on all rows. What files
    that are really written prune is ``applied_accuracy``."""
    from layoutpilot.evaluate.measures import r2_identity
    from layoutpilot.operators import replay, sampling

    table = load(spark, sf, "lineitem").select(*{*base.TIE, *T.FILTER_COLUMNS}, "_metadata")
    placed = layouts.arrival(table, 500).drop("_metadata")
    manifest = placed.groupBy("file_id").agg(F.count("*").alias("bytes")).withColumn("file_path", F.col("file_id").cast("string"))
    total = manifest.agg(F.sum("bytes")).first()[0]
    chosen = sampling.sample_files(manifest, int(total * 0.4), "v1")
    sample = placed.join(F.broadcast(chosen.select("file_id")), "file_id").drop("file_id")
    leaves = layouts.target_leaves(total, max(1, total // 32), int(total * 0.4), 16)
    columns = list(dict.fromkeys(c for key in base.KEYS.values() for c in key))

    def replayed(rows):
        own = layouts.bounded_sample(rows, columns, base.TIE)
        routes = {k: layouts.route(layouts.build_tree(own, key, leaves, 16), key) for k, key in base.KEYS.items()}
        return replay.replay(base.preds(spark, sf), layouts.stats_of_trees(rows.drop("file_id"), routes, base.columns(), T.FILTER_COLUMNS))

    predicted, observed = (replayed(rows).select("layout_id", "pred", F.col("p").alias(name)) for rows, name in ((sample, "predicted"), (placed, "observed")))
    return predicted.join(observed, ["layout_id", "pred"]).groupBy("layout_id").agg(r2_identity(F.col("observed"), F.col("predicted")).alias("r2"), F.count("*").alias("n"))


@query("capture_scans", "SELECT 'lineitem' AS scan, 'l_discount,l_quantity,l_shipdate' AS filtered, 4 AS columns, count(*) AS rows_out FROM lineitem WHERE l_shipdate >= TIMESTAMP '1996-01-01 00:00:00' AND l_shipdate < TIMESTAMP '1997-01-01 00:00:00' AND l_discount BETWEEN 0.05 AND 0.07 AND l_quantity < 24")
def _capture(spark, sf):
    """What capture reads from a plan, and the rows that the captured form, put on the table again, lets through."""
    from layoutpilot.plans.capture import capture_scans

    table = load(spark, sf, "lineitem")
    df = table.where("l_shipdate >= TIMESTAMP_NTZ '1996-01-01 00:00:00' AND l_shipdate < TIMESTAMP_NTZ '1997-01-01 00:00:00' AND l_discount BETWEEN 0.05 AND 0.07 AND l_quantity < 24").select("l_extendedprice", "l_discount")
    (scan,) = capture_scans(df)
    paths = sorted({a.path for c in scan.form.clauses for a in c})
    return table.where(scan.form.column()).agg(F.lit("lineitem").alias("scan"), F.lit(",".join(paths)).alias("filtered"), F.lit(len(scan.columns)).alias("columns"), F.count("*").alias("rows_out"))


@query("scan_counters", "SELECT count(*) AS rows_out FROM lineitem")
def _counters(spark, sf):
    from layoutpilot.plans.capture import scan_counters

    return spark.createDataFrame([(scan_counters(load(spark, sf, "lineitem").select("l_partkey"))["numOutputRows"],)], "rows_out long")


@query("scan_files")
def _scan_files(spark, sf):
    """Files of a clustered table that a scan reads and that it is spared, from the executed plan and the manifest. Rows-only."""
    from layoutpilot.plans.capture import scan_counters

    t = _table(spark, sf)
    got = scan_counters(t.read(_window("l_shipdate", "1997-03-01", "1997-04-01")).select("l_partkey"))
    every = t.files().count()
    return spark.createDataFrame([(every, got["numFiles"], every - got["numFiles"], got["numOutputRows"])], "files long, files_read long, files_pruned long, rows_out long")


def _stream(spark, sf):
    from layoutpilot.streaming import telemetry_stream as S

    return S, S.event_stream(spark, sf)


def _drained(spark, df, mode="append"):
    from layoutpilot.streaming import telemetry_stream as S

    return S.drain(df, f"lp_{uuid.uuid4().hex}", scratch(spark, "stream"), mode)


def _drained_on_disk(spark, df, mode="append"):
    """The same with state that spills: one entry an event or user does not fit the executors' heaps."""
    name = "spark.sql.streaming.stateStore.providerClass"
    before = spark.conf.get(name, None)
    spark.conf.set(name, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        return _drained(spark, df, mode)
    finally:
        spark.conf.set(name, before) if before else spark.conf.unset(name)


@query("stream_daily", "SELECT date_diff('day', DATE '1970-01-01', CAST(ts AS DATE)) AS day, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def _stream_daily(spark, sf):
    S, e = _stream(spark, sf)
    return _drained(spark, S.daily_buckets(e), "complete").select(F.floor(F.unix_seconds("day") / 86400).cast("long").alias("day"), "event_type", "n")


@query("stream_dedupe", "SELECT count(DISTINCT event_id) AS n FROM events")
def _stream_dedupe(spark, sf):
    S, e = _stream(spark, sf)
    twice = e.withColumn("copy", F.explode(F.array(F.lit(0), F.lit(1)))).drop("copy")
    return _drained_on_disk(spark, S.once(twice).select("event_id")).agg(F.count("*").alias("n"))


@query("stream_session")
def _stream_session(spark, sf):
    S, e = _stream(spark, sf)
    return _drained_on_disk(spark, S.bursts(e).select("user_id", "n"))


@query("stream_late")
def _stream_late(spark, sf):
    """Closed days only: what the watermark of one day has passed."""
    S, e = _stream(spark, sf)
    return _drained(spark, S.daily_buckets(e)).select(F.floor(F.unix_seconds("day") / 86400).cast("long").alias("day"), "event_type", "n")


@query("stream_state", "SELECT user_id % 50 AS table_id, count(*) AS n FROM events GROUP BY 1")
def _stream_state(spark, sf):
    S, e = _stream(spark, sf)
    out = _drained_on_disk(spark, S.with_state(e), "update")
    return out.groupBy("table_id").agg(F.max("n").alias("n"))


@query("stream_static_join", "SELECT event_type, n_name, count(*) AS n FROM events JOIN nation ON user_id % 25 = n_nationkey GROUP BY 1, 2")
def _stream_static(spark, sf):
    _, e = _stream(spark, sf)
    joined = e.join(F.broadcast(load(spark, sf, "nation")), F.col("user_id") % 25 == F.col("n_nationkey"))
    return _drained(spark, joined.groupBy("event_type", "n_name").agg(F.count("*").alias("n")), "complete")
