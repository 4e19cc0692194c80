"""Queries that once made their data up, or read a table's schema alone, read the given tables."""

import duckdb
import pytest

import __spark_entry__ as entry

SF = "/root/testdata/sf0.001"


@pytest.mark.parametrize("name,table", [("capture_scans", "lineitem"), ("feedback_latest", "events"), ("loss_causes", "events"), ("recursive_cte", None), ("catalog_clustered", None)])
def test_rows_of_given_tables_equal_their_sql(spark, name, table):
    df = entry.queries()[name](spark, SF)
    if table:
        assert f"{table}.parquet" in df._jdf.queryExecution().executedPlan().toString()
    con = duckdb.connect()
    for t in ("lineitem", "events", "orders"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    cur = con.execute(entry.oracle_sql()[name])
    assert df.columns == [d[0] for d in cur.description]
    plain = lambda r: tuple(round(x, 9) if isinstance(x, float) else x for x in r)
    got = sorted(map(plain, df.collect()))
    assert got == sorted(map(plain, cur.fetchall())) and got


def test_captured_atoms_are_counted_on_their_tables(spark):
    rows = entry.queries()["captured_benchmark"](spark, SF).collect()
    li = spark.read.parquet(f"{SF}/lineitem.parquet")
    flags = [r for r in rows if r.table_name == "lineitem" and r.path == "l_returnflag"]
    assert flags and all(0 <= r.rows_out <= r.n * li.count() for r in rows if r.table_name == "lineitem")
    assert any(r.rows_out > 0 for r in rows)
