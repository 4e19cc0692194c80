"""Ablations of the loop, the comparison with expert keys, and extensions."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from layoutpilot.catalogue import base
from layoutpilot.catalogue.workloads import H
from layoutpilot.config import DEFAULT, Config
from layoutpilot.evaluate import measures as M
from layoutpilot.functions.vectorised import ranked_leaf
from layoutpilot.operators import layouts, replay, sampling
from layoutpilot.registry import load, query
from layoutpilot.workloads import trace as T

RES = base.sql(*base.VERIFIED)
TIES = {"lineitem": base.TIE, "orders": ["o_orderkey"], "customer": ["c_custkey"], "part": ["p_partkey"]}


@query("expert_comparison")
def _expert(spark, sf):
    """Per benchmark table: the key that the replay of the captured scans chooses, beside the expert's."""
    from layoutpilot.plans.advise import EXPERT, advise, benchmark_scans

    scans = benchmark_scans(spark, sf, {k: v for k, v in H.items() if k[0] == "h"})
    out = []
    for name, expert in EXPERT.items():
        got = {r.key_id: r.verified for r in advise(load(spark, sf, name), scans[name], TIES[name], extra_keys=(expert,) if expert else ()).collect()}
        best = max((k for k in got if k != "stored"), key=lambda k: (got[k], -k.count(","), k))
        out.append((name, len(scans[name]), best, got[best], expert, got.get(expert) if expert else None, got["stored"]))
    return spark.createDataFrame(out, "table_name string, scans int, key string, verified double, expert string, expert_verified double, stored double")


@query("captured_benchmark")
def _captured(spark, sf):
    """Atoms that capture finds in the benchmark's plans, by table, column and operation, and the rows that they let through: one pass
    over each table for all its atoms."""
    from layoutpilot.plans.advise import benchmark_scans

    out = None
    for t, forms in benchmark_scans(spark, sf, H).items():
        atoms = [a for f in forms for c in f.clauses for a in c]
        if not atoms:
            continue
        counts = load(spark, sf, t).agg(F.array(*[F.struct(F.lit(a.path).alias("path"), F.lit(a.op).alias("op"), F.count_if(a.column()).alias("rows_out")) for a in atoms]).alias("a"))
        one = counts.select(F.lit(t).alias("table_name"), F.inline("a"))
        out = one if out is None else out.unionByName(one)
    return out.groupBy("table_name", "path", "op").agg(F.count("*").alias("n"), F.sum("rows_out").alias("rows_out"))


@query("simulate_ablations")
def _ablations(spark, sf):
    """The 30-day loop under drift with one part changed at a time: number of changes, verifications, scans saved with the key of each day."""
    from dataclasses import replace

    from layoutpilot.plans.loop import Advisor, daily_benefits, run_days

    rows = daily_benefits(spark, sf)
    realised = {(r["day"], r["key_id"]): r["verified"] for r in rows}
    short = replace(DEFAULT, window_days=7)
    variants = {
        "default": Advisor(short), "no feedback": Advisor(short, feedback=False), "heuristic only": Advisor(short, verify=False), "literal bar": Advisor(short, growth_mode="literal"),
        "one candidate": Advisor(replace(short, top_k=1)), "single columns": Advisor(replace(short, max_cols=1)), "window 30": Advisor(Config()),
        **{f"alpha {a}": Advisor(replace(short, alpha=a)) for a in (1.0, 1.5, 4.0)},
    }
    out = []
    for name, a in variants.items():
        own = [r for r in rows if a.config.max_cols > 1 or "," not in r["key_id"]]
        log = run_days(own, a)
        saved = sum(realised[r["day"], r["key"]] for r in log)
        out.append((name, sum(r["changed"] for r in log), sum(r["proposed"].count(";") + 1 for r in log if r["proposed"]), float(saved)))
    first = next(r["key"] for r in run_days(rows, Advisor(short)) if r["changed"])
    out.append(("one shot", 1, 6, float(sum(v for (_, k), v in realised.items() if k == first))))
    out.append(("no key", 0, 0, float(sum(v for (_, k), v in realised.items() if not k))))
    return spark.createDataFrame(out, "variant string, changes int, verified int, saved double")


@query("explain_decisions")
def _explain(spark, sf):
    from layoutpilot.plans.loop import Advisor, daily_benefits, run_days

    a = Advisor()
    run_days(daily_benefits(spark, sf), a)
    return spark.createDataFrame([(x,) for x in a.explain()], "decision string")


@query("sampler_choices")
def _samplers(spark, sf):
    """R squared of predicted against full-table pruning under file, stratified and row samples, and with leaves as thin as one row."""
    key = ["l_shipdate", "l_partkey"]
    table = load(spark, sf, "lineitem").select(*{*base.TIE, *T.FILTER_COLUMNS}, "_metadata")
    placed = layouts.arrival(table, 500).drop("_metadata").persist()
    manifest = placed.groupBy("file_id").agg(F.count("*").alias("bytes")).withColumn("file_path", F.col("file_id").cast("string"))
    total = placed.count()
    of = lambda m: placed.join(F.broadcast(m.select("file_id")), "file_id")
    samples = {
        "files": of(sampling.sample_files(manifest, total // 5)), "stratified": of(sampling.sample_files(manifest, total // 5, strata="file_id")), "rows": sampling.sample_rows(placed, base.TIE[:4], 0.2),
        "thin leaves": of(sampling.sample_files(manifest, total // 50)),
    }
    preds, out = base.preds(spark, sf), None
    full = layouts.file_stats(placed.drop("file_id").withColumn("file_id", layouts.route(layouts.build_tree(layouts.bounded_sample(placed, key, base.TIE), key, 32, 1), key)), base.columns(), T.FILTER_COLUMNS, "x")
    observed = replay.replay(preds, full).select("pred", F.col("p").alias("observed"))
    for name, s in samples.items():
        tree = layouts.build_tree(layouts.bounded_sample(s, key, base.TIE), key, 32, 1)
        stats = layouts.file_stats(s.drop("file_id").withColumn("file_id", layouts.route(tree, key)), base.columns(), T.FILTER_COLUMNS, name)
        pair = replay.replay(preds, stats).select(F.col("layout_id").alias("sampler"), "pred", F.col("p").alias("predicted")).join(observed, "pred")
        out = pair if out is None else out.unionByName(pair)
    return out.groupBy("sampler").agg(M.r2_identity(F.col("observed"), F.col("predicted")).alias("r2"))


@query("pinned_protection", base.sql(base.SQL_LAYOUTS, base.SQL_STATS, base.SQL_REPLAY) + ", pins AS (SELECT pred FROM preds ORDER BY n DESC, pred LIMIT 20) SELECT c.layout_id, count(*) FILTER (c.p < b.p) AS worse, count(*) FILTER (c.p < b.p) > 0 AS rejected FROM replayed c JOIN replayed b ON b.pred = c.pred AND b.layout_id = 'l_shipdate' WHERE c.layout_id <> 'l_shipdate' AND c.pred IN (SELECT pred FROM pins) GROUP BY c.layout_id")
def _pinned(spark, sf):
    """A key is rejected if any pinned predicate would prune less than with the key in place."""
    pins = base.preds(spark, sf).orderBy(F.desc("n"), "pred").limit(20).select("pred")
    r = base.replayed(spark, sf).join(pins, "pred", "left_semi")
    now = r.where("layout_id = 'l_shipdate'").select("pred", F.col("p").alias("p_now"))
    worse = F.sum(F.when(F.col("p") < F.col("p_now"), 1).otherwise(0))
    return r.where("layout_id <> 'l_shipdate'").join(now, "pred").groupBy("layout_id").agg(worse.alias("worse"), (worse > 0).alias("rejected"))


@query("cold_start", T.cte("preds") + ", u AS (SELECT table_id, path, sum(n) AS n FROM fleet JOIN (SELECT DISTINCT pred, path FROM pred_atoms) USING (pred) GROUP BY 1, 2), z AS (SELECT table_id, sqrt(sum(n * n)) AS z FROM u GROUP BY 1), c AS (SELECT a.table_id, b.table_id AS neighbour, sum(a.n * b.n) / (max(x.z) * max(y.z)) AS sim FROM u a JOIN u b ON a.path = b.path AND a.table_id < 5 AND b.table_id >= 5 JOIN z x ON x.table_id = a.table_id JOIN z y ON y.table_id = b.table_id GROUP BY 1, 2) SELECT table_id, round(max(sim), 6) AS sim FROM c GROUP BY table_id")
def _cold(spark, sf):
    """For tables without history of their own, how close the nearest table is by the columns its scans use."""
    paths = F.array_distinct(F.transform("atoms", lambda a: a["path"]))
    u = base.fleet(spark, sf).select("table_id", "n", F.explode(paths).alias("path")).groupBy("table_id", "path").agg(F.sum("n").alias("n"))
    z = u.groupBy("table_id").agg(F.sqrt(F.sum(F.col("n") * F.col("n"))).alias("z"))
    a = u.where("table_id < 5").join(z, "table_id").select(F.col("table_id").alias("a"), "path", F.col("n").alias("na"), F.col("z").alias("za"))
    b = u.where("table_id >= 5").join(z, "table_id").select(F.col("table_id").alias("b"), "path", F.col("n").alias("nb"), F.col("z").alias("zb"))
    sim = a.join(b, "path").groupBy("a", "b").agg((F.sum(F.col("na") * F.col("nb")) / (F.max("za") * F.max("zb"))).alias("sim"))
    return sim.groupBy(F.col("a").alias("table_id")).agg(F.round(F.max("sim"), 6).alias("sim"))


@query("joint_budget", RES + ", g AS (SELECT table_id, max(verified - base) AS gain FROM results GROUP BY table_id) SELECT table_id, round(gain, 6) AS gain FROM g WHERE gain > 40 QUALIFY row_number() OVER (ORDER BY round(gain, 6) DESC, table_id) * 40 <= 800")
def _budget(spark, sf):
    """Tables that share a budget of 800 table reads: the largest gains first."""
    g = base.fleet_results(spark, sf).groupBy("table_id").agg(F.round(F.max(F.col("verified") - F.col("base")), 6).alias("gain")).where("gain > 40")
    order = Window.orderBy(F.desc("gain"), "table_id")  # one row a table
    return g.withColumn("r", F.row_number().over(order)).where(F.col("r") * DEFAULT.rewrite_reads <= 800).select("table_id", "gain")


@query("json_path_pruning", "WITH f AS (SELECT ntile(64) OVER (ORDER BY CAST(json_extract_string(props, '$.k') AS INTEGER), event_id) AS file_id, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k FROM events), s AS (SELECT file_id, min(k) AS lo, max(k) AS hi FROM f GROUP BY file_id) SELECT CAST(k AS BIGINT) AS k, CAST(count(*) FILTER (hi < k OR lo > k) AS BIGINT) AS pruned FROM s, (SELECT unnest(range(0, 100, 7)) AS k) GROUP BY k")
def _json(spark, sf):
    """File statistics on a path inside JSON text, which the method leaves to later."""
    k = F.try_variant_get(F.parse_json("props"), "$.k", "int")
    f = load(spark, sf, "events").select("event_id", k.alias("k")).withColumn("file_id", F.ntile(64).over(Window.orderBy("k", "event_id")))
    s = f.groupBy("file_id").agg(F.min("k").alias("lo"), F.max("k").alias("hi"))
    probes = spark.range(0, 100, 7).withColumnRenamed("id", "k")
    return probes.crossJoin(F.broadcast(s)).groupBy("k").agg(F.sum(F.when((F.col("hi") < F.col("k")) | (F.col("lo") > F.col("k")), 1).otherwise(0)).alias("pruned"))


BIT = "CAST('0x' || substr(md5(CAST(user_id AS VARCHAR)), 1, 4) AS BIGINT) % 63"


@query("secondary_bitset", f"WITH f AS (SELECT event_id // 100 AS file_id, bit_or(1::BIGINT << CAST({BIT} AS INTEGER)) AS bits FROM events GROUP BY 1) SELECT count(*) FILTER (bits & (1::BIGINT << CAST((SELECT {BIT} FROM (SELECT 10 AS user_id)) AS INTEGER)) = 0) AS pruned, count(*) AS files FROM f")
def _bitset(spark, sf):
    """A small bit set per file for a column off the key: files without the bit of the value are skipped."""
    bit = lambda c: F.expr("1L") * 0 + F.pow(F.lit(2.0), F.conv(F.substring(F.md5(c.cast("string")), 1, 4), 16, 10).cast("long") % 63).cast("long")
    f = load(spark, sf, "events").groupBy(F.floor(F.col("event_id") / 100).cast("long").alias("file_id")).agg(F.bit_or(bit(F.col("user_id"))).alias("bits"))
    absent = F.col("bits").bitwiseAND(bit(F.lit(10))) == 0
    return f.agg(F.sum(F.when(absent, 1).otherwise(0)).alias("pruned"), F.count("*").alias("files"))


@query("ordered_keys")
def _ordered(spark, sf):
    """Both orders of the pair's columns, each verified: the exact trees by ranks, all rows routed to both in one pass."""
    rows = load(spark, sf, "lineitem").select(*{*base.TIE, *T.FILTER_COLUMNS})
    routes = {">".join(k): ranked_leaf(layouts.exact_rank_tree(rows, k, base.TIE, 5), k, base.TIE, 5) for k in (["l_shipdate", "l_partkey"], ["l_partkey", "l_shipdate"])}
    return replay.verified_benefit(base.preds(spark, sf), replay.replay(base.preds(spark, sf), layouts.stats_of_trees(rows, routes, base.columns(), T.FILTER_COLUMNS)))


@query("compression_guard")
def _compression(spark, sf):
    """Bytes of a sample written under each key over those in stored order; a key that grows them too much would be refused."""
    from layoutpilot.sources.scratch import scratch

    table = load(spark, sf, "lineitem").select(*{*base.TIE, *T.FILTER_COLUMNS})
    sample = sampling.sample_rows(table, base.TIE[:4], 0.3)
    sizes = []
    for key_id, key in {"stored": [], **base.KEYS}.items():
        path = scratch(spark, "encoded")
        (sample.coalesce(1).sortWithinPartitions(*key) if key else sample.coalesce(1)).write.parquet(path)
        sizes.append((key_id, spark.read.parquet(path).select(F.sum(F.lit(0)), F.max("_metadata.file_size")).first()[1]))
    first = sizes[0][1]
    return spark.createDataFrame([(k, int(b), b / first) for k, b in sizes], "key_id string, bytes long, ratio double")


@query("adaptive_file_size", "SELECT CAST(ts AS DATE) AS day, CASE WHEN date_diff('day', CAST(ts AS DATE), DATE '2024-01-31') <= 3 THEN 50 WHEN date_diff('day', CAST(ts AS DATE), DATE '2024-01-31') <= 10 THEN 200 ELSE 1000 END AS rows_per_file, CAST(ceil(count(*) / (CASE WHEN date_diff('day', CAST(ts AS DATE), DATE '2024-01-31') <= 3 THEN 50.0 WHEN date_diff('day', CAST(ts AS DATE), DATE '2024-01-31') <= 10 THEN 200.0 ELSE 1000.0 END)) AS BIGINT) AS files FROM events GROUP BY 1, 2, date_diff('day', CAST(ts AS DATE), DATE '2024-01-31')")
def _file_size(spark, sf):
    """Small files for hot recent days, large ones for cold."""
    d = load(spark, sf, "events").groupBy(F.to_date("ts").alias("day")).agg(F.count("*").alias("n"))
    age = F.datediff(F.lit("2024-01-31").cast("date"), F.col("day"))
    d = d.withColumn("rows_per_file", F.when(age <= 3, 50).when(age <= 10, 200).otherwise(1000))
    return d.select("day", "rows_per_file", F.ceil(F.col("n") / F.col("rows_per_file")).alias("files"))


@query("stream_upsert", "SELECT date_diff('day', DATE '1970-01-01', CAST(ts AS DATE)) AS day, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def _upsert(spark, sf):
    from layoutpilot.sources.scratch import scratch
    from layoutpilot.streaming import telemetry_stream as S

    path = scratch(spark, "upsert")
    S.upsert_daily(S.event_stream(spark, sf), path, scratch(spark, "stream"))
    rows = spark.read.parquet(path).groupBy("day", "event_type").agg(F.max("n").alias("n"))
    return rows.select(F.floor(F.unix_seconds("day") / 86400).cast("long").alias("day"), "event_type", "n")
