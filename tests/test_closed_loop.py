"""The closed loop on tables of files, and the layouts and selectivities it is made of."""

import pytest
from pyspark.sql import Window
from pyspark.sql import functions as F

from layoutpilot.catalogue import base
from layoutpilot.catalogue import closed_loop as C
from layoutpilot.config import Config
from layoutpilot.functions.vectorised import ranked_leaf, walked_leaf
from layoutpilot.operators import layouts, replay, selectivity
from layoutpilot.registry import load
from layoutpilot.workloads import trace as T

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def lineitem(spark):
    return load(spark, SF, "lineitem").select(*C.ROWS)


def test_arrival_numbers_chunks_file_by_file(spark, tmp_path):
    where = str(tmp_path / "t")
    load(spark, SF, "lineitem").repartition(4).write.parquet(where)
    sizes = [r["count"] for r in layouts.arrival(spark.read.parquet(where), 500).groupBy("file_id").count().collect()]
    assert sum(sizes) == load(spark, SF, "lineitem").count() and max(sizes) <= 500 and len(sizes) >= 12


def test_tiles_are_those_of_one_window(lineitem):
    for tiles, first in ((64, "l_partkey"), (7, "l_quantity"), (1, "l_discount")):
        got = layouts.with_tile(lineitem, F.col(first), base.TIE, tiles, "tile")
        want = F.ntile(tiles).over(Window.orderBy(first, *base.TIE)) - 1
        assert got.withColumn("want", want).where("tile <> want").count() == 0
    assert layouts.with_tile(lineitem.limit(0), F.col("l_partkey"), base.TIE, 8, "tile").count() == 0


def test_no_layout_sorts_all_rows_in_one_task(lineitem):
    for df in (layouts.by_range(lineitem, "l_partkey", base.TIE), layouts.at_random(lineitem, base.TIE), layouts.z_order(lineitem, ["l_shipdate", "l_partkey"], base.TIE)):
        assert "SinglePartition" not in df._jdf.queryExecution().executedPlan().toString()


def test_rank_tree_on_the_whole_table_is_kd_rank(spark, lineitem):
    for key in (["l_quantity"], ["l_shipdate", "l_partkey"]):
        sample = layouts.bounded_sample(lineitem, list(dict.fromkeys([*key, *base.TIE])), base.TIE)
        cuts = layouts.rank_tree(sample, key, base.TIE, 5)
        both = layouts.kd_rank(lineitem, key, base.TIE, 5).withColumn("leaf", ranked_leaf(cuts, key, base.TIE, 5))
        assert both.where("leaf <> file_id").count() == 0


def test_walk_is_the_nested_expression(spark, lineitem):
    rows = lineitem.withColumn("l_returnflag", F.when(F.col("l_quantity") > 5, F.col("l_returnflag"))).withColumn("l_shipdate", F.when(F.col("l_quantity") < 40, F.col("l_shipdate")))
    for key in (["l_returnflag", "l_shipdate"], ["l_quantity", "l_partkey"], ["l_returnflag"]):
        tree = layouts.build_tree(layouts.bounded_sample(rows, key, base.TIE), key, 32, 20)
        assert rows.withColumn("a", layouts.route(tree, key)).withColumn("b", walked_leaf(tree, key)).where("a <> b").count() == 0


def test_a_tree_of_many_leaves_is_planned(spark, lineitem):
    tree = layouts.build_tree(layouts.bounded_sample(lineitem, ["l_extendedprice"], base.TIE), ["l_extendedprice"], 2000, 1)
    leaves = lineitem.withColumn("leaf", layouts.route(tree, ["l_extendedprice"])).groupBy("leaf").count()
    assert leaves.count() == sum(d < 0 for _, d, _ in tree) > 1000


def test_statistics_of_many_trees_in_one_pass(spark, lineitem):
    keys = [["l_partkey"], ["l_quantity", "l_shipdate"]]
    routes = {",".join(k): layouts.route(layouts.build_tree(layouts.bounded_sample(lineitem, k, base.TIE), k, 16), k) for k in keys}
    got = layouts.stats_of_trees(lineitem, routes, base.columns(), T.FILTER_COLUMNS)
    for k, r in routes.items():
        one = layouts.file_stats(lineitem.withColumn("file_id", r), base.columns(), T.FILTER_COLUMNS, k)
        assert got.where(F.col("layout_id") == k).exceptAll(one).count() == one.exceptAll(got).count() == 0


def test_one_pass_selectivities(spark):
    table = load(spark, SF, "lineitem")
    holes = table.withColumn("l_quantity", F.when(F.col("l_partkey") % 3 > 0, F.col("l_quantity"))).withColumn("l_discount", F.when(F.col("l_partkey") % 5 == 0, F.lit(float("nan"))).otherwise(F.col("l_discount")))
    for rows in (table, holes):
        preds = T.folded(T.trace(spark, SF))
        once = {(r.pred, r.path): r.sigma for r in selectivity.sigma_once(preds, rows, base.columns(), T.FILTER_COLUMNS).collect()}
        exact = {(r.pred, r.path): r.sigma for r in selectivity.sigma_exact(preds, selectivity.value_counts(rows, base.columns(), T.FILTER_COLUMNS)).collect()}
        assert once == pytest.approx(exact)


@pytest.fixture(scope="module")
def passes(spark):
    loop = C._loop(spark, SF, Config(min_leaf_rows=16))
    before = loop.table.read().select(*C.ROWS).collect()
    return loop, before, loop.run(T.trace(spark, SF), C.NOW), loop.run(T.trace(spark, SF), C.NOW)


def test_a_pass_applies_what_it_verified(spark, passes):
    loop, before, first, second = passes
    assert first["changed"] and first["before"] is None and loop.key == first["after"] == "l_partkey,l_shipdate"
    assert sorted(map(tuple, loop.table.read().select(*C.ROWS).collect())) == sorted(map(tuple, before))
    chosen = next(k for k in first["keys"] if k["chosen"])
    assert chosen["verified"] == max(k["verified"] for k in first["keys"]) > chosen["base"]
    assert len(first["keys"]) <= 6 and loop.table.snapshot()["epochs"][-1]["key"] == loop.key.split(",")
    real = replay.verified_benefit(T.folded(T.trace(spark, SF)), loop.observed(T.folded(T.trace(spark, SF)))).first()["verified"]
    assert abs(real - chosen["verified"]) < 0.02 * chosen["verified"]


def test_a_second_pass_keeps_the_key(passes):
    loop, _, _, second = passes
    assert not second["changed"] and loop.changes == 1 and len(loop.explain()) == 2
    deltas = [f[6] for f in loop.feedback]
    assert deltas and all(-1 <= d <= 1 for d in deltas)


def test_few_scans_and_manual_keys_are_left_alone(spark, passes):
    loop = passes[0]
    few = loop.run(T.trace(spark, SF).limit(5), C.NOW)
    loop.mode, was = "manual", loop.mode
    by_hand = loop.run(T.trace(spark, SF), C.NOW)
    loop.mode = was
    assert few["reason"] == "too few scans" and by_hand["reason"] == "the key is set by hand" and not few["changed"]


def test_compaction_closes_the_gap_oldest_first(spark):
    e = load(spark, SF, "events").select("event_id", "user_id", "value")
    cols, kinds = {"event_id": F.col("event_id"), "user_id": F.col("user_id")}, {"event_id": "l", "user_id": "l"}
    from layoutpilot.plans.closed_loop import TableLoop
    from layoutpilot.sources.manifest import ClusteredTable
    from layoutpilot.sources.scratch import scratch

    table = ClusteredTable(spark, scratch(spark, "gap"))
    for k, key in enumerate((["event_id"], ["value"], ["user_id"])):
        table.append(layouts.kd_value(e.where(F.col("event_id") % 3 == k), key, ["event_id"], 4, 8), key, cols, kinds)
    loop = TableLoop(spark, table, cols, kinds, ["event_id"], Config(min_leaf_rows=8), leaves=4)
    assert loop.close_gap(1) == [0] and [x["epoch"] for x in table.snapshot()["epochs"]] == [1, 2, 3]
    assert loop.close_gap(1 << 40) == [1] and loop.close_gap(1 << 40) == []
    assert {tuple(x["key"]) for x in table.snapshot()["epochs"]} == {("user_id",)}
    assert sorted(map(tuple, table.read().select("event_id", "user_id", "value").collect())) == sorted(map(tuple, e.collect()))


def test_a_dead_writer_is_not_in_the_way(spark, tmp_path):
    from layoutpilot.sources.manifest import ClusteredTable

    e = load(spark, SF, "events").select("event_id").withColumn("file_id", F.lit(0).cast("long"))
    t = ClusteredTable(spark, str(tmp_path / "t"))
    e.write.partitionBy("file_id").parquet(f"{t.path}/epoch=0-left-behind")
    t.append(e, None, {"event_id": F.col("event_id")}, {"event_id": "l"})
    assert t.read().count() == e.count()


def test_a_raised_ceiling_never_verifies_less_at_two_columns_than_at_one(spark):
    from layoutpilot.catalogue import queries

    rows = {r.max_cols: r.verified for r in queries()["raised_ceiling"](spark, SF).collect()}
    assert rows[2] >= rows[1] > 0 and set(rows) == {1, 2, 3, 4}
