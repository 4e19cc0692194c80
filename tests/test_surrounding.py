import duckdb
import pytest

import __spark_entry__ as entry


def _both(spark, folder, name, tables):
    con = duckdb.connect()
    for t in tables:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{folder}/{t}.parquet/*.parquet'")
    cur = con.execute(entry.oracle_sql()[name])
    df = entry.queries()[name](spark, str(folder))
    assert df.columns == [d[0] for d in cur.description]
    return sorted(map(tuple, df.collect())), sorted(cur.fetchall()), df


def test_lateral_join_with_repeated_customer_keys(spark, tmp_path):
    spark.createDataFrame([(1,), (1,), (2,), (3,), (3,), (3,), (4,)], "c_custkey long").write.parquet(f"{tmp_path}/customer.parquet")
    spark.createDataFrame([(10, 1, 5.0), (11, 1, 7.0), (12, 2, 1.0), (13, 2, 2.0), (14, 2, 2.0), (15, 3, 9.0)], "o_orderkey long, o_custkey long, o_totalprice double").write.parquet(f"{tmp_path}/orders.parquet")
    got, want, _ = _both(spark, tmp_path, "join_lateral", ["customer", "orders"])
    assert got == want and len(got) == 6


def test_range_join_makes_no_pairs(spark, tmp_path):
    nan = float("nan")
    spark.createDataFrame([(k % 40, None if k == 7 else nan if k == 8 else 900.0 + k % 90) for k in range(300)], "p_partkey long, p_retailprice double").write.parquet(f"{tmp_path}/part.parquet")
    spark.createDataFrame([(float(k % 70),) for k in range(900)] + [(None,), (nan,), (float("inf"),), (-1.0,)], "value double").write.parquet(f"{tmp_path}/events.parquet")
    got, want, df = _both(spark, tmp_path, "join_range_binned", ["part", "events"])
    assert got == want and got
    assert "sequence(" not in df._jdf.queryExecution().optimizedPlan().toString()


@pytest.mark.parametrize("name", ["stream_dedupe", "stream_session", "stream_late"])
def test_appended_stream_rows_are_not_held_by_the_driver(spark, sf, name):
    before = {t.name for t in spark.catalog.listTables()}
    df = entry.queries()[name](spark, sf)
    assert df.count() > 0
    assert {t.name for t in spark.catalog.listTables()} == before
    events = spark.read.parquet(f"{sf}/events.parquet")
    if name == "stream_dedupe":
        assert df.first()[0] == events.select("event_id").distinct().count()
