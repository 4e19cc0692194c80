"""The closed loop on tables of many files: how they are written, read and cut."""

import pytest
from pyspark.sql import functions as F

from layoutpilot.catalogue import base
from layoutpilot.catalogue import closed_loop as C
from layoutpilot.operators import layouts, selectivity, value_trees
from layoutpilot.registry import load
from layoutpilot.sources import manifest
from layoutpilot.workloads import trace as T

SF = "/root/testdata/sf0.001"


@pytest.mark.parametrize("few", [(0, 7), (60, 3)])
def test_trees_of_several_keys_with_any_bounds(spark, monkeypatch, few):
    """Cuts that fall inside bins of many values, with nulls, NaN, ties and keys that give way."""
    monkeypatch.setattr(value_trees, "BINS", few[0])
    monkeypatch.setattr(value_trees, "QUANTILES", few[1])
    rows = load(spark, SF, "lineitem").withColumn("l_discount", F.when(F.col("l_partkey") % 3 > 0, F.col("l_discount")).otherwise(F.lit(float("nan"))))
    rows = rows.withColumn("l_quantity", F.when(F.col("l_partkey") % 5 > 2, F.lit(7.0)).when(F.col("l_partkey") % 5 > 0, F.col("l_quantity"))).withColumn("l_tax", F.lit(1.0))
    keys = [["l_partkey", "l_shipdate"], ["l_discount", "l_partkey"], ["l_quantity"], ["l_tax", "l_shipdate"], ["l_shipdate", "l_quantity"], ["l_tax"]]
    clean = rows.withColumn("l_discount", F.when(~F.isnan("l_discount"), F.col("l_discount")))
    plain = lambda tree: [(n, d, str(v)) for n, d, v in tree]
    for key, got in zip(keys, layouts.exact_value_trees(rows, keys, 24, 16)):
        assert plain(got) == plain(layouts.build_tree(clean.select(*key).toPandas(), key, 24, 16)), key


def test_many_files_are_written_whole_one_a_leaf(spark, monkeypatch, tmp_path):
    monkeypatch.setattr(manifest, "MANY", 2)
    rows = layouts.arrival(load(spark, SF, "lineitem"), 100)
    rows = rows.withColumn("l_quantity", F.when(F.col("l_partkey") % 3 > 0, F.col("l_quantity")))
    t = manifest.ClusteredTable(spark, str(tmp_path / "t"))
    t.append(rows, None, base.columns(), T.FILTER_COLUMNS)
    back, want = t.read(), rows.drop("file_id")
    assert back.schema == want.schema and back.exceptAll(want).count() == want.exceptAll(back).count() == 0
    assert t.files().count() == rows.select("file_id").distinct().count() == len(list((tmp_path / "t").glob("epoch=*/leaf-*.parquet")))
    assert t.manifest().where("bytes > 0").agg(F.sum("rows")).first()[0] == rows.count()
    sizes = back.groupBy(F.col("_metadata.file_path")).count().agg(F.max("count")).first()[0]
    assert sizes == 100 and spark.conf.get("spark.sql.files.openCostInBytes").lower() not in ("65536", "65536b")


def test_a_snapshot_is_read_once_a_pass(spark, monkeypatch):
    loop = C._loop(spark, SF)
    reads, read = [], manifest.ClusteredTable.read
    monkeypatch.setattr(manifest.ClusteredTable, "read", lambda self, *a, **k: reads.append(1) or read(self, *a, **k))
    assert loop.run(T.trace(spark, SF), C.NOW)["changed"] and len(reads) == 2  # for all stages, and to write


def test_bins_counted_in_batches_give_the_same_selectivities(spark, monkeypatch):
    rows = load(spark, SF, "lineitem").withColumn("l_quantity", F.when(F.col("l_partkey") % 3 > 0, F.col("l_quantity")).otherwise(F.lit(float("nan"))))
    rows = rows.withColumn("l_returnflag", F.when(F.col("l_partkey") % 5 > 0, F.col("l_returnflag")))
    preds = T.folded(T.trace(spark, SF))
    used = []
    counted = value_trees.bound_counts
    monkeypatch.setattr(value_trees, "bound_counts", lambda *a: used.append(1) or counted(*a))
    got = {(r.pred, r.path): r.sigma for r in selectivity.sigma_once(preds, rows, base.columns(), T.FILTER_COLUMNS).collect()}
    want = {(r.pred, r.path): r.sigma for r in selectivity.sigma_exact(preds, selectivity.value_counts(rows, base.columns(), T.FILTER_COLUMNS)).collect()}
    assert used and got == pytest.approx(want)
