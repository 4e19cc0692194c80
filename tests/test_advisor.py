import pytest
from pyspark.sql import functions as F

from layoutpilot.catalogue import base
from layoutpilot.config import Config
from layoutpilot.operators import benefit, feedback, layouts, replay, sampling, selectivity
from layoutpilot.plans.loop import Advisor, daily_benefits, run_days
from layoutpilot.registry import load
from layoutpilot.workloads import trace as T

SF = "/root/testdata/sf0.01"


@pytest.fixture(scope="module")
def unit(spark):
    return T.folded(T.trace(spark, SF), unit_projection=True).cache()


@pytest.fixture(scope="module")
def sigmas(spark, unit):
    return selectivity.sigma_exact(unit, base.counts(spark, SF)).cache()


def test_trace_folds_to_known_predicates(unit):
    assert unit.count() == 252 and unit.agg(F.sum("n")).first()[0] == 10_000


def test_estimates_match_the_anchors(unit, sigmas):
    keys = benefit.enumerate_keys(benefit.benefit_single(unit, sigmas))
    got = {r.key_id: round(r.est, 2) for r in benefit.benefit_keys(unit, sigmas, keys).collect()}
    want = {"l_shipdate": 3648.40, "l_partkey": 3768.84, "l_quantity": 1832.38, "l_discount": 1311.02, "l_returnflag": 670.56, "l_partkey,l_shipdate": 5848.92, "l_partkey,l_quantity": 5601.22}
    assert {k: got[k] for k in want} == pytest.approx(want, abs=0.006)


def test_verified_match_the_anchors(spark, unit):
    got = {r.layout_id: round(r.verified, 2) for r in replay.verified_benefit(unit, replay.replay(unit, base.stats(spark, SF))).collect()}
    want = {"stored": 196.00, "l_shipdate": 3784.16, "l_partkey": 3905.27, "l_quantity": 1816.41, "l_partkey,l_shipdate": 5519.64}
    assert got == pytest.approx(want, abs=0.006)


def test_replay_equals_brute_force_and_rank_counting(spark, unit):
    stats = base.stats(spark, SF).where("layout_id = 'l_partkey'").cache()
    some = unit.where("pred LIKE 'l_partkey%' AND pred NOT LIKE '%&%'").limit(15)
    got = {r.pred: r.pruned for r in replay.replay(some, stats).collect()}
    ranks = {r.pred: r.pruned for r in replay.replay_ranges(some, stats).collect()}
    bounds = [(r.lo_l, r.hi_l) for r in stats.where("path = 'l_partkey'").collect()]
    for r in some.collect():
        a = r.atoms[0]
        assert got[r.pred] == ranks[r.pred] == sum(hi < a.lo_l or lo > a.hi_l for lo, hi in bounds)


def test_sigma_bounds_and_histogram(spark, unit, sigmas):
    assert sigmas.where("sigma < 0 OR sigma > 1").count() == 0
    edges = selectivity.bin_edges(load(spark, SF, "lineitem"), {"l_shipdate": base.columns()["l_shipdate"], "l_partkey": F.col("l_partkey")})
    atoms = unit.select("pred", F.explode("atoms").alias("a")).select("pred", "a.*").join(edges, "path")
    est = atoms.select("pred", "path", selectivity.sigma_hist(F.col("lo_l").cast("double"), F.col("hi_l").cast("double"), F.col("edges")).alias("h"))
    assert est.join(sigmas, ["pred", "path"]).where("abs(h - sigma) > 0.02").count() == 0


def test_six_keys_of_three_columns(spark):
    ranked = spark.createDataFrame([("a", 3.0), ("b", 2.0), ("c", 1.0)], "path string, est double")
    assert {r.key_id for r in benefit.enumerate_keys(ranked).collect()} == {"a", "b", "c", "a,b", "a,c", "b,c"}
    assert benefit.enumerate_keys(ranked, max_cols=3).count() == 7


def test_feedback_policies(spark):
    log = spark.sql("SELECT * FROM (VALUES (1, TIMESTAMP '2024-01-05', 'a', -0.2D), (1, TIMESTAMP '2024-01-20', 'a', 0.1D), (1, TIMESTAMP '2024-01-12', 'a', 0.4D)) AS t(table_id, run_ts, key_id, delta)")
    value = lambda p: feedback.active_corrections(log, p).first()["delta"]
    assert value("latest") == 0.1 and value("mean") == pytest.approx(0.1) and -0.2 < value("decay") < 0.4
    gone = feedback.drop_renamed(spark.createDataFrame([(1, "a,b", 0.1), (1, "c", 0.2)], "table_id int, key_id string, delta double"), spark.createDataFrame([(1, "b")], "table_id int, path string"))
    assert [r.key_id for r in gone.collect()] == ["c"]


def test_tree_invariants(spark):
    li = load(spark, SF, "lineitem").select("l_shipdate", "l_partkey", *[c for c in base.TIE if c != "l_partkey"])
    rank = layouts.kd_rank(li, ["l_shipdate", "l_partkey"], base.TIE).groupBy("file_id").count()
    sizes = [r["count"] for r in rank.collect()]
    assert len(sizes) == 64 and max(sizes) - min(sizes) <= 1
    value = layouts.kd_value(load(spark, SF, "customer"), ["c_mktsegment"], ["c_custkey"], leaves=8)
    assert value.groupBy("c_mktsegment").agg(F.countDistinct("file_id").alias("f")).where("f > 1").count() == 0
    assert value.count() == load(spark, SF, "customer").count()
    single = layouts.build_tree(spark.createDataFrame([(5,)] * 500, "x int").toPandas(), ["x"], 8)
    assert len(single) == 1
    assert layouts.target_leaves(100, 10, 200, 64) == 3


def test_one_column_tree_prunes_nearly_all(spark, unit, sigmas):
    r = replay.replay(unit, base.stats(spark, SF)).where("layout_id = 'l_partkey'").join(sigmas.where("path = 'l_partkey'"), "pred")
    assert r.where("p < 1 - sigma - 3.0 / 64").count() == 0


def test_samples(spark):
    man = spark.createDataFrame([(f"f{i}", 10) for i in range(200)], "file_path string, bytes int")
    kept = sampling.sample_files(man, 300)
    assert kept.count() == 30 and kept.agg(F.sum("bytes")).first()[0] <= 300
    merged = sampling.maintain(sampling.bottom_k(man.where("file_path < 'f15'"), 25), man.where("file_path >= 'f15'"), 25)
    assert {r.file_path for r in merged.collect()} == {r.file_path for r in sampling.bottom_k(man, 25).collect()}


def test_loop_gates_and_no_regression():
    a = Advisor()
    got = a.tick("d1", {"x": (10.0, 100), "y": (0.5, 100)}, 0.0, lambda ks: {k: {"x": 2.0, None: 5.0}.get(k, 0.0) for k in ks})
    assert not got["changed"] and a.delta["x"] == pytest.approx(-0.08)
    assert not a.tick("d2", {"x": (10.0, 100)}, 5.0, lambda ks: pytest.fail("damped below the bar"))["changed"]
    got = a.tick("d3", {"x": (10.0, 100), "z": (40.0, 50)}, 5.0, lambda ks: {k: {"z": 30.0, None: 5.0}.get(k, 0.0) for k in ks})
    assert got["changed"] and a.key == "z" and "changed to z" in a.explain()[-1]
    first = Advisor()
    assert first.tick("d1", {"x": (0.2, 9)}, 0.0, lambda ks: {k: 0.1 if k else 0.0 for k in ks})["reason"] == "first look"


def test_simulation_is_stable_and_ablations(spark):
    rows = daily_benefits(spark, SF, drift=False)
    calm = run_days(rows, Advisor())
    assert sum(r["changed"] for r in calm) == 1 and calm[-1]["key"] == "l_partkey,l_shipdate"
    assert all(r["verified"] > r["base"] for r in calm if r["changed"])
    one = run_days(rows, Advisor(Config(top_k=1)))
    blind = run_days(rows, Advisor(verify=False))
    assert one[-1]["key"] and blind[-1]["key"]
    moved = run_days(daily_benefits(spark, SF, drift=True), Advisor(Config(window_days=5)))
    assert 1 <= sum(r["changed"] for r in moved) <= 8
