"""Stage 5: sampling, trees, statistics, replay and the winner."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from layoutpilot.catalogue import base
from layoutpilot.operators import layouts, replay, sampling
from layoutpilot.registry import load, query
from layoutpilot.workloads import trace as T

FILES = "files AS (SELECT CAST((row_number() OVER () - 1) // 1000 AS BIGINT) AS file_id FROM lineitem), man AS (SELECT 'f' || file_id AS file_path, count(*) AS rows, 100 * count(*) AS bytes FROM files GROUP BY file_id), o AS (SELECT *, md5('s1:' || file_path) AS h FROM man)"


def _manifest(spark, sf):
    return layouts.arrival(load(spark, sf, "lineitem").select("l_orderkey", "_metadata")).groupBy("file_id").agg(F.count("*").alias("rows")).select(F.concat(F.lit("f"), F.col("file_id")).alias("file_path"), "rows", (F.col("rows") * 100).alias("bytes"))


@query("sample_files_md5", "WITH " + FILES + " SELECT file_path, rows, bytes FROM o WHERE CAST('0x' || substr(h, 1, 8) AS BIGINT) < 0.25 * 4294967296")
def _sample_md5(spark, sf):
    return sampling.sample_share(_manifest(spark, sf), 0.25, "s1")


@query("sample_files_cap", "WITH " + FILES + ", r AS (SELECT *, sum(bytes) OVER (ORDER BY h, file_path) AS upto FROM o) SELECT file_path, rows, bytes FROM r WHERE upto <= 1500000")
def _sample_cap(spark, sf):
    return sampling.sample_files(_manifest(spark, sf), 1_500_000, "s1")


@query("sample_files_stratified", "WITH " + FILES + ", t AS (SELECT *, ntile(4) OVER (ORDER BY CAST(substr(file_path, 2) AS BIGINT)) AS stratum FROM o), r AS (SELECT *, sum(bytes) OVER (PARTITION BY stratum ORDER BY h, file_path) AS upto FROM t) SELECT file_path, CAST(stratum AS INTEGER) AS stratum, bytes FROM r WHERE upto <= 300000")
def _sample_strata(spark, sf):
    man = _manifest(spark, sf).withColumn("place", F.substring("file_path", 2, 20).cast("long"))
    return sampling.sample_files(man, 1_200_000, "s1", strata="place", n_strata=4).select("file_path", "stratum", "bytes")


@query("sample_rows_md5", "SELECT l_orderkey, l_partkey, l_suppkey, l_linenumber FROM lineitem WHERE CAST('0x' || substr(md5(concat_ws('-', l_orderkey, l_partkey, l_suppkey, l_linenumber)), 1, 8) AS BIGINT) < 0.05 * 4294967296")
def _sample_rows(spark, sf):
    cols = ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber"]
    return sampling.sample_rows(load(spark, sf, "lineitem").select(*cols), cols, 0.05)


@query("sample_incremental", "WITH " + FILES + " SELECT file_path, h FROM o QUALIFY row_number() OVER (ORDER BY h, file_path) <= 12")
def _sample_inc(spark, sf):
    man = _manifest(spark, sf)
    old = sampling.bottom_k(man.where("file_path < 'f3'"), 12, "s1")
    return sampling.maintain(old, man.where("file_path >= 'f3'"), 12, "s1").select("file_path", "h")


def _leaf_query(name, key_id, sql_cols="layout_id, file_id, count(*) AS rows_in"):
    @query(name, "WITH " + base.SQL_LAYOUTS + f" SELECT file_id, count(*) AS rows_in, min(l_partkey) AS pk_lo, max(l_partkey) AS pk_hi, min(l_quantity) AS q_lo FROM placed WHERE layout_id = '{key_id}' GROUP BY file_id")
    def run(spark, sf):
        rows = layouts.kd_rank(load(spark, sf, "lineitem").select(*{*base.TIE, *T.FILTER_COLUMNS}), base.KEYS[key_id], base.TIE)
        return rows.groupBy("file_id").agg(F.count("*").alias("rows_in"), F.min("l_partkey").alias("pk_lo"), F.max("l_partkey").alias("pk_hi"), F.min("l_quantity").alias("q_lo"))


_leaf_query("kd_rank_1d", "l_shipdate")
_leaf_query("kd_rank_2d", "l_partkey,l_shipdate")


def _value_leaves(spark, sf, table, key, tie, **how):
    """Leaves of the sampled tree on whole tables of fixed columns; rows-only, tests hold its invariants."""
    rows = layouts.kd_value(load(spark, sf, table).select(*{*tie, *key}), key, tie, **how)
    return rows.groupBy("file_id").agg(F.count("*").alias("rows_in"), *[F.min(c).alias(f"{c}_lo") for c in key], *[F.max(c).alias(f"{c}_hi") for c in key])


query("kd_value_1d")(lambda s, d: _value_leaves(s, d, "customer", ["c_mktsegment"], ["c_custkey"], leaves=8))
query("kd_value_2d")(lambda s, d: _value_leaves(s, d, "lineitem", ["l_shipdate", "l_partkey"], base.TIE))
query("kd_widest")(lambda s, d: _value_leaves(s, d, "lineitem", ["l_discount", "l_partkey"], base.TIE, widest=True))
query("kd_min_rows")(lambda s, d: _value_leaves(s, d, "part", ["p_size"], ["p_partkey"], leaves=512, min_rows=20))


@query("kd_leaf_sizes", "WITH " + base.SQL_LAYOUTS + ", s AS (SELECT layout_id, file_id, count(*) AS n FROM placed GROUP BY 1, 2) SELECT layout_id, count(*) AS files, min(n) AS least, max(n) AS most FROM s GROUP BY layout_id")
def _sizes(spark, sf):
    s = base.stats(spark, sf).select("layout_id", "file_id", "row_count").distinct()
    return s.groupBy("layout_id").agg(F.count("*").alias("files"), F.min("row_count").alias("least"), F.max("row_count").alias("most"))


LONG = """ SELECT layout_id, file_id, 'l_shipdate' AS path, sd_lo AS lo_l, sd_hi AS hi_l, CAST(NULL AS DOUBLE) AS lo_d, CAST(NULL AS DOUBLE) AS hi_d, CAST(NULL AS VARCHAR) AS lo_s, CAST(NULL AS VARCHAR) AS hi_s, rows_in AS row_count FROM wide
 UNION ALL SELECT layout_id, file_id, 'l_partkey', pk_lo, pk_hi, NULL, NULL, NULL, NULL, rows_in FROM wide UNION ALL SELECT layout_id, file_id, 'l_quantity', NULL, NULL, q_lo, q_hi, NULL, NULL, rows_in FROM wide
 UNION ALL SELECT layout_id, file_id, 'l_discount', NULL, NULL, d_lo, d_hi, NULL, NULL, rows_in FROM wide UNION ALL SELECT layout_id, file_id, 'l_returnflag', NULL, NULL, NULL, NULL, r_lo, r_hi, rows_in FROM wide"""
_SHOW = ["layout_id", "file_id", "path", "lo_l", "hi_l", "lo_d", "hi_d", "lo_s", "hi_s", "row_count"]


@query("impute_all_columns", "WITH " + base.SQL_LAYOUTS + ", " + base.SQL_STATS + LONG)
def _impute(spark, sf):
    return base.stats(spark, sf).select(*_SHOW)


@query("impute_key_only", "WITH " + base.SQL_LAYOUTS + ", " + base.SQL_STATS + " SELECT layout_id, file_id, 'l_partkey' AS path, pk_lo AS lo_l, pk_hi AS hi_l FROM wide WHERE layout_id = 'l_partkey'")
def _impute_key(spark, sf):
    return base.stats_of(spark, sf, "l_partkey", only=["l_partkey"]).select("layout_id", "file_id", "path", "lo_l", "hi_l")


@query("file_stats_virtual", "WITH " + base.SQL_LAYOUTS + ", " + base.SQL_STATS + ", x AS (" + LONG + ") SELECT * FROM x WHERE layout_id = 'stored'")
def _virtual(spark, sf):
    return base.stats_of(spark, sf, "stored").select(*_SHOW)


#: One literal file table and one atom for each operation, in both engines.
V_FILES = "(VALUES (1, 0, 10, 0, 5), (2, 10, 20, 2, 5), (3, 7, 7, 0, 5), (4, NULL, NULL, 5, 5), (5, 21, 30, 0, 5)) AS f(file_id, lo, hi, nulls, n)"
VERDICTS = {
    "range": ("range", 11, 20, "n > nulls AND (hi >= 11) AND (lo <= 20)"),
    "in": ("range", 7, 7, "n > nulls AND hi >= 7 AND lo <= 7"),
    "neq": ("not_equal", 7, 7, "n > nulls AND NOT (lo = 7 AND hi = 7)"),
    "null": ("is_null", None, None, "nulls > 0"),
    "not_null": ("not_null", None, None, "n > nulls"),
    "opaque": ("opaque", None, None, "true"),
}
for _name, (_op, _lo, _hi, _sql) in VERDICTS.items():

    @query(f"verdict_{_name}", f"SELECT file_id, coalesce({_sql}, false) AS may_match FROM {V_FILES}")
    def _verdict(spark, sf, op=_op, lo=_lo, hi=_hi):
        from layoutpilot.functions.columns import may_match

        f = spark.sql(f"SELECT * FROM {V_FILES}")
        stat = {"lo_l": F.col("lo").cast("long"), "hi_l": F.col("hi").cast("long"), "null_count": F.col("nulls"), "row_count": F.col("n"), "has_nan": F.lit(False)}
        atom = {"op": F.lit(op), "type_class": F.lit("l"), "lo_l": F.lit(lo).cast("long"), "hi_l": F.lit(hi).cast("long"), "lo_incl": F.lit(True), "hi_incl": F.lit(True)}
        none = F.lit(None)
        return f.select("file_id", F.coalesce(may_match(lambda n: atom.get(n, none), lambda n: stat.get(n, none)), F.lit(False)).alias("may_match"))


@query("verdict_prefix", "WITH f AS (SELECT (page_id // 10) AS file_id, min(url) AS lo, max(url) AS hi, count(*) FILTER (starts_with(url, 'https://m')) AS hits FROM pages GROUP BY 1) SELECT file_id, hi >= 'https://m' AND lo < 'https://n' AS may_match, hits FROM f")
def _prefix(spark, sf):
    f = load(spark, sf, "pages").groupBy(F.floor(F.col("page_id") / 10).cast("long").alias("file_id")).agg(F.min("url").alias("lo"), F.max("url").alias("hi"), F.sum(F.col("url").startswith("https://m").cast("long")).alias("hits"))
    from layoutpilot.plans.predicates import prefix_bounds

    lo, hi = prefix_bounds("https://m")
    return f.select("file_id", ((F.col("hi") >= lo) & (F.col("lo") < hi)).alias("may_match"), "hits")


REP = base.sql(base.SQL_LAYOUTS, base.SQL_STATS, base.SQL_REPLAY)


@query("replay_scans", REP + " SELECT layout_id, pred, pruned, files FROM replayed")
def _replay(spark, sf):
    return base.replayed(spark, sf).select("layout_id", "pred", "pruned", "files")


@query("replay_rank_count", REP + " SELECT layout_id, pred, pruned, files FROM replayed WHERE pred IN (SELECT pred FROM pred_atoms GROUP BY pred HAVING count(*) = 1 AND min(type_class) = 'l' AND min(op) = 'range')")
def _rank_count(spark, sf):
    return replay.replay_ranges(base.preds(spark, sf), base.stats(spark, sf)).select("layout_id", "pred", "pruned", "files")


@query("verified_benefit", REP + " SELECT layout_id, round(sum(w * p), 6) AS verified FROM preds JOIN replayed USING (pred) GROUP BY layout_id")
def _verified(spark, sf):
    return replay.verified_benefit(base.preds(spark, sf), base.replayed(spark, sf)).select("layout_id", F.round("verified", 6).alias("verified"))


@query("pick_winner", REP + ", v AS (SELECT layout_id, sum(w * p) AS verified FROM preds JOIN replayed USING (pred) GROUP BY layout_id) SELECT layout_id, round(verified, 6) AS verified, round((SELECT verified FROM v WHERE layout_id = 'stored'), 6) AS base, true AS commit FROM v WHERE layout_id <> 'stored' ORDER BY v.verified DESC LIMIT 1")
def _winner(spark, sf):
    out = replay.pick_winner(replay.verified_benefit(base.preds(spark, sf), base.replayed(spark, sf)), "stored")
    return out.select("layout_id", F.round("verified", 6).alias("verified"), F.round("base", 6).alias("base"), "commit")


@query("pick_winner_fleet", base.sql(*base.VERIFIED) + ", r AS (SELECT *, row_number() OVER (PARTITION BY table_id ORDER BY verified DESC, length(key_id), key_id) AS r FROM results) SELECT table_id, key_id, round(verified, 6) AS verified, verified > base AS commit FROM r WHERE r = 1")
def _winner_fleet(spark, sf):
    v = replay.verified_benefit(base.fleet(spark, sf), base.replayed(spark, sf), "table_id")
    return replay.pick_winner(v, "stored", "table_id").select("table_id", F.col("layout_id").alias("key_id"), F.round("verified", 6).alias("verified"), "commit")


@query("policy_heuristic_only", base.sql(*base.VERIFIED) + ", r AS (SELECT *, row_number() OVER (PARTITION BY table_id ORDER BY round(est, 6) DESC, length(key_id), key_id) AS r FROM results) SELECT table_id, key_id, round(verified - base, 6) AS gain FROM r WHERE r = 1")
def _heuristic(spark, sf):
    from pyspark.sql import Window

    order = Window.partitionBy("table_id").orderBy(F.desc(F.round("est", 6)), F.length("key_id"), "key_id")
    r = base.fleet_results(spark, sf).withColumn("r", F.row_number().over(order)).where("r = 1")
    return r.select("table_id", "key_id", F.round(F.col("verified") - F.col("base"), 6).alias("gain"))


#: The same replay with verdicts on the columns of a layout's key alone.
OWN = base.SQL_REPLAY.replace("WHEN op <> 'range' THEN true", "WHEN op <> 'range' OR NOT list_contains(string_split(layout_id, ','), path) THEN true").replace("matched", "own_matched").replace("replayed AS", "own AS")


@query("stats_key_only_loss", REP + ", " + OWN + " SELECT layout_id, pred, o.pruned AS pruned_by_key_stats, r.pruned FROM own o JOIN replayed r USING (layout_id, pred) WHERE layout_id <> 'stored'")
def _key_only(spark, sf):
    """Files that statistics on the key's columns alone prune, beside those that statistics on all columns prune."""
    own = []
    for key_id, key in base.KEYS.items():  # apart, for a column has statistics in one layout and not in another
        alone = base.stats(spark, sf).where((F.col("layout_id") == key_id) & F.col("path").isin(key))
        own.append(replay.replay(base.preds(spark, sf), alone))
    own = reduce(DataFrame.unionByName, own).select("layout_id", "pred", F.col("pruned").alias("pruned_by_key_stats"))
    return own.join(base.replayed(spark, sf).select("layout_id", "pred", "pruned"), ["layout_id", "pred"])


@query("policy_oracle", base.sql(*base.VERIFIED) + " SELECT table_id, round(max(verified), 6) AS best FROM results GROUP BY table_id")
def _oracle(spark, sf):
    """The best any of the keys can do, by building each of them."""
    return base.fleet_results(spark, sf).groupBy("table_id").agg(F.round(F.max("verified"), 6).alias("best"))
