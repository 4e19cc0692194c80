import duckdb
import pytest

import __spark_entry__ as entry
from layoutpilot.catalogue import base
from layoutpilot.operators import layouts

SF = "/root/testdata/sf0.001"


@pytest.fixture()
def small_samples(monkeypatch):
    """Bounded samples far below the table, as with tables of over 200,000 rows."""
    whole = layouts.bounded_sample
    monkeypatch.setattr(layouts, "bounded_sample", lambda table, key, tie, rows=300: whole(table, key, tie, min(rows, 300)))


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in ("lineitem", "events", "part"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return con


@pytest.mark.parametrize("key", [["l_shipdate"], ["l_quantity"], ["l_shipdate", "l_partkey"], ["l_partkey", "l_partkey", "l_shipdate"]])
def test_exact_tree_has_the_leaves_of_the_rank_rule(spark, key):
    from layoutpilot.functions.vectorised import ranked_leaf

    rows = spark.read.parquet(f"{SF}/lineitem.parquet")
    cuts = layouts.exact_rank_tree(rows, key, base.TIE, 5)
    got = rows.withColumn("file_id", ranked_leaf(cuts, key, base.TIE, 5))
    want = layouts.kd_rank(rows, key, base.TIE, 5)
    cols = [*base.TIE, "file_id"]
    assert got.select(*cols).exceptAll(want.select(*cols)).count() == 0


@pytest.mark.parametrize("name", ["kd_leaf_sizes", "impute_all_columns", "impute_key_only", "prune_rate", "replay_scans", "replay_rank_count", "stats_key_only_loss", "r2_identity", "r2_identity_udaf"])
def test_tables_larger_than_a_sample_equal_their_sql(spark, duck, small_samples, name):
    df = entry.queries()[name](spark, SF + "/.")  # a folder of its own: nothing kept from other tests
    cols = sorted(df.columns)
    cur = duck.execute(entry.oracle_sql()[name])
    names = [d[0] for d in cur.description]
    plain = lambda x: round(x, 6) + 0.0 if isinstance(x, float) else x
    assert sorted(tuple(str(plain(r[c])) for c in cols) for r in df.collect()) == sorted(tuple(str(plain(dict(zip(names, r))[c])) for c in cols) for r in cur.fetchall())


def test_ordered_keys_equal_the_rank_rule(spark):
    from layoutpilot.operators import replay
    from layoutpilot.workloads import trace as T

    got = {r.layout_id: r.verified for r in entry.queries()["ordered_keys"](spark, SF).collect()}
    for key in (["l_shipdate", "l_partkey"], ["l_partkey", "l_shipdate"]):
        rows = layouts.kd_rank(spark.read.parquet(f"{SF}/lineitem.parquet"), key, base.TIE, levels=5)
        stats = layouts.file_stats(rows, base.columns(), T.FILTER_COLUMNS, "x")
        (want,) = replay.verified_benefit(base.preds(spark, SF), replay.replay(base.preds(spark, SF), stats)).collect()
        assert got[">".join(key)] == pytest.approx(want.verified, abs=1e-6)


def test_ordered_keys_sort_no_whole_table(spark, monkeypatch):
    def refuse(*a, **k):
        raise AssertionError("windows over the whole table")

    monkeypatch.setattr(layouts, "kd_rank", refuse)
    assert entry.queries()["ordered_keys"](spark, SF).count() == 2


@pytest.mark.parametrize("key", [["l_shipdate"], ["l_discount", "l_partkey"], ["l_returnflag", "l_quantity"], ["l_returnflag"]])
def test_exact_value_tree_is_the_tree_of_all_rows(spark, key):
    from pyspark.sql import functions as F

    rows = spark.read.parquet(f"{SF}/lineitem.parquet")
    for table in (rows, rows.withColumn("l_discount", F.when(F.col("l_partkey") % 3 > 0, F.col("l_discount")))):
        want = layouts.build_tree(table.select(*key).toPandas(), key, 24, 16)
        plain = lambda v: str(v)
        assert [(n, d, plain(v)) for n, d, v in layouts.exact_value_tree(table, key, 24, 16)] == [(n, d, plain(v)) for n, d, v in want]


def test_the_loop_verifies_on_whole_tables(spark, duck, monkeypatch):
    """No sample of rows on the driver, and the SQL's results however large the table."""

    def refuse(*a, **k):
        raise AssertionError("rows on the driver")

    monkeypatch.setattr(layouts, "bounded_sample", refuse)
    got = sorted((r.key_id, round(r.est, 4), round(r.verified, 4), round(r.base, 4), r.chosen) for r in entry.queries()["closed_loop_now"](spark, SF).collect())
    assert got == sorted((a, round(b, 4), round(c, 4), round(d, 4), e) for a, b, c, d, e in duck.execute(entry.oracle_sql()["closed_loop_now"]).fetchall())
