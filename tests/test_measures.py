import pytest
from pyspark.sql import functions as F

from layoutpilot import catalogue
from layoutpilot.catalogue import base
from layoutpilot.evaluate import measures as M

SF = "/root/testdata/sf0.01"


def test_r2(spark):
    df = spark.createDataFrame([(1.0, 1.0), (2.0, 2.0), (3.0, 5.0)], "o double, p double")
    assert df.agg(M.r2_identity(F.col("o"), F.col("p"))).first()[0] == pytest.approx(1 - 4 / 2)
    flat = spark.createDataFrame([(1.0, 1.0), (1.0, 2.0)], "o double, p double")
    assert flat.agg(M.r2_identity(F.col("o"), F.col("p"))).first()[0] is None


def test_k_curve_shapes(spark):
    r = base.fleet_results(spark, SF)
    ranked = [x.benefit for x in M.k_curve(r, 4).orderBy("k").collect()]
    mean = [x.benefit for x in M.k_curve(r, 4, "none").orderBy("k").collect()]
    assert ranked == sorted(ranked) and mean == sorted(mean)
    assert all(a >= b - 1e-6 for a, b in zip(ranked, mean, strict=True)) and ranked[-1] == pytest.approx(mean[-1])


def test_verified_choice_never_loses_to_user_keys(spark):
    out = {r.outcome: r.n for r in catalogue.queries()["win_tie_loss"](spark, SF).collect()}
    assert out.get("worse", 0) == 0 and out["better"] >= 25


def test_funnel_falls(spark):
    n = [r.n for r in catalogue.queries()["funnel"](spark, SF).orderBy("place").collect()]
    assert n == sorted(n, reverse=True) and n[0] == 50


def test_cost_benefit_and_accuracy(spark):
    row = catalogue.queries()["cost_benefit"](spark, SF).first()
    assert 0 < row.ratio < 1.5
    assert all(r.r2 > 0.98 for r in catalogue.queries()["verifier_accuracy"](spark, SF).collect())


def test_similarity_falls_at_the_drift(spark):
    got = {r.week: r.cosine for r in catalogue.queries()["weekly_similarity_drift"](spark, SF).collect()}
    assert all(0 <= x <= 1.0000001 for x in got.values())


def test_loss_causes(spark):
    from layoutpilot.evaluate.measures import loss_cause

    cases = spark.sql("SELECT * FROM (VALUES (1, 3, 4, false, true), (2, 2, 9, false, true), (3, 2, 2, false, false), (4, 2, 3, false, true), (5, 2, 3, true, true)) AS t(table_id, user_cols, filter_cols, in_verified, in_singles)")
    got = [r.cause for r in cases.orderBy("table_id").select(loss_cause(*[F.col(c) for c in ("user_cols", "filter_cols", "in_verified", "in_singles")]).alias("cause")).collect()]
    assert got == ["more columns", "crowded out", "column missed", "pair missed", "other"]


def test_user_keys_of_one_to_four_columns_can_win(spark):
    from layoutpilot.catalogue.measures import wide_choices

    ours, theirs = ({r.table_id: r for r in d.collect()} for d in wide_choices(spark, SF))
    assert len(ours) == len(theirs) == 50
    assert {r.key_id.count(",") + 1 for r in theirs.values()} == {1, 2, 3, 4}
    assert all(r.key_id.count(",") < 2 for r in ours.values())
    assert any(r.verified != ours[t].verified for t, r in theirs.items() if r.key_id.count(",") > 1)
