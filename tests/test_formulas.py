import pytest
from pyspark.sql import functions as F

from layoutpilot.functions import columns as C


def one(spark, c):
    return spark.range(1).select(c.alias("x")).first()["x"]


def test_backoff(spark):
    s = lambda *v: C.combined_sigma(F.array(*[F.lit(float(x)) for x in v]))
    assert one(spark, s(0.25, 0.04)) == pytest.approx(0.02)
    assert one(spark, s(0.04, 0.25, 0.125)) == pytest.approx(0.04 * 0.125**0.5 * 0.25 ** (1 / 3))
    assert one(spark, s(0.3)) == pytest.approx(0.3)


def test_growth_bar(spark):
    bars = lambda mode: [one(spark, C.growth_bar(F.lit(n), mode=mode)) for n in range(4)]
    assert bars("floored") == [1, 1, 3, 7] and bars("literal") == [0, 1, 3, 7]
    assert one(spark, C.growth_bar(F.lit(5), alpha=1.0, mode="literal")) == 0


def test_feedback(spark):
    d = lambda v, e, n: one(spark, C.correction(F.lit(v), F.lit(e), F.lit(n)))
    assert d(60.0, 100.0, 200) == pytest.approx(-0.2)
    assert one(spark, C.adjusted(F.lit(180.0), F.lit(-0.2), F.lit(400))) == pytest.approx(100)
    assert d(500.0, 0.0, 100) == 1 and d(0.0, 500.0, 100) == -1 and d(5.0, 1.0, 0) == 0
    assert one(spark, C.adjusted(F.lit(100.0), C.correction(F.lit(60.0), F.lit(100.0), F.lit(200)), F.lit(200))) == pytest.approx(60)


def test_costs_and_rates(spark):
    assert one(spark, C.write_cost(F.lit(1.0))) == 40
    assert one(spark, C.write_intensity(F.lit(50e9), F.lit(100e9), F.lit(10))) == pytest.approx(0.05)
    assert one(spark, C.write_intensity(F.lit(1.0), F.lit(10.0), F.lit(0))) == float("inf")
    assert one(spark, C.prune_rate(F.lit(75), F.lit(25)) * 0.2) == pytest.approx(0.15)
    assert one(spark, C.prune_rate(F.lit(0), F.lit(0))) == 0


def test_margin(spark):
    assert one(spark, C.margin(F.lit(50.0), F.lit(100.0))) == pytest.approx(1.05)
    assert one(spark, C.passes_margin(F.lit(1.0), F.lit(0.0), F.lit(10.0)))
    assert not one(spark, C.passes_margin(F.lit(10.5), F.lit(10.0)))


def test_signature(spark):
    q = ["SELECT a FROM t WHERE x = 5 AND y IN ('a','b')", "select a  from t where x=7 and y in ('zz')", "SELECT a FROM t WHERE x = 123 AND y IN ('q', 'r', 'it''s')", "SELECT b FROM t WHERE x = 5"]
    sigs = [r.s for r in spark.createDataFrame([(x.replace("x=7", "x = 7"),) for x in q], "q string").select(C.query_signature(F.col("q")).alias("s")).collect()]
    assert sigs[0] == sigs[1] == sigs[2] != sigs[3]
