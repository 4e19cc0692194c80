import datetime
import os
import subprocess
import sys

import duckdb
import pytest

import __spark_entry__ as entry

ROOT = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
SF = "/root/testdata/sf0.001"


def _norm(rows, cols):
    def one(x):
        x = x.item() if hasattr(x, "item") else x
        return None if isinstance(x, float) and x != x else round(x, 4) + 0.0 if isinstance(x, float) else x

    return sorted(tuple(str(one(r[c])) for c in cols) for r in rows)


@pytest.fixture(scope="module")
def duck():
    from layoutpilot.registry import TABLES

    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return con


def _names():
    from layoutpilot import catalogue

    return sorted(catalogue.oracle_sql())


#: Queries that once filtered on ids or hid rows behind a filter: on whole tables in both engines.
WHOLE = "project_expressions null_safe_equal nested_field join_range_binned join_lateral set_except set_except_all fn_regex fn_date fn_explode fn_json stats_key_only_loss".split()


@pytest.mark.parametrize("name", sorted({*_names()[::4], *WHOLE}))
def test_a_quarter_of_the_twins_at_the_smallest_size(spark, duck, name):
    df = entry.queries()[name](spark, SF)
    cols = sorted(df.columns)
    cur = duck.execute(entry.oracle_sql()[name])
    names = [d[0] for d in cur.description]
    assert sorted(names) == cols
    assert _norm([r.asDict() for r in df.collect()], cols) == _norm([dict(zip(names, r, strict=True)) for r in cur.fetchall()], cols)


def test_entry(spark):
    (row,) = entry.entry(spark).collect()
    assert row.commit and row.layout_id == "l_partkey,l_shipdate"


def test_imports_without_the_training_data_operators(tmp_path):
    for name in os.listdir(ROOT):
        if name not in (".git", "corpus_pipeline.py"):
            os.symlink(f"{ROOT}/{name}", tmp_path / name) if name != "layoutpilot" else None
    os.mkdir(tmp_path / "layoutpilot")
    for name in os.listdir(f"{ROOT}/layoutpilot"):
        if name != "llm":
            os.symlink(f"{ROOT}/layoutpilot/{name}", tmp_path / "layoutpilot" / name)
    code = "import __spark_entry__ as e; q = e.queries(); assert len(q) > 150 and not any(n.startswith('op') or n == 'pipeline' for n in q); assert e.oracle_sql()"
    subprocess.run([sys.executable, "-B", "-c", code], cwd=tmp_path, check=True, env={**os.environ, "PYTHONPATH": str(tmp_path)})


def test_nothing_else_names_the_subpackage():
    for folder, _, files in os.walk(f"{ROOT}/layoutpilot"):
        if "/llm" in folder:
            continue
        for f in files:
            if f.endswith(".py"):
                assert "layoutpilot.llm" not in open(f"{folder}/{f}").read()


def test_capture_reads_predicates(spark):
    from layoutpilot.plans.capture import capture_scans

    li = spark.read.parquet(f"{SF}/lineitem.parquet")
    df = li.where("(l_partkey IN (1, 2) OR l_quantity > 45) AND l_returnflag LIKE 'R%' AND l_shipdate >= TIMESTAMP_NTZ '1997-01-01 00:00:00' AND l_tax * 2 > l_discount").select("l_orderkey")
    (scan,) = capture_scans(df)
    kinds = sorted(tuple(sorted((a.path, a.op) for a in c)) for c in scan.form.clauses)
    assert (("l_partkey", "in_set"), ("l_quantity", "range")) in kinds and (("l_returnflag", "prefix"),) in kinds
    ship = next(a for c in scan.form.clauses for a in c if a.path == "l_shipdate" and a.op == "range")
    assert ship.lo == datetime.datetime(1997, 1, 1) and any(a.op == "opaque" for c in scan.form.clauses for a in c)
    assert "l_comment" not in scan.columns and "l_linestatus" not in scan.columns


def test_statements(spark):
    from layoutpilot.plans.statements import mode_of, run_sql

    spark.sql("DROP TABLE IF EXISTS lp_stmt")
    run_sql(spark, "CREATE TABLE lp_stmt (a INT, b INT) USING parquet CLUSTER BY DELEGATED")
    assert mode_of(spark, "lp_stmt") == "managed"
    run_sql(spark, "ALTER TABLE lp_stmt CLUSTER BY (b)")
    assert mode_of(spark, "lp_stmt") == "manual"
    spark.sql("DROP TABLE lp_stmt")


def test_statistics_on_the_key_alone_prune_no_more(spark):
    rows = entry.queries()["stats_key_only_loss"](spark, SF).collect()
    assert {r.layout_id for r in rows} == {"l_shipdate", "l_partkey", "l_quantity", "l_partkey,l_shipdate"}
    assert all(r.pruned_by_key_stats <= r.pruned for r in rows) and any(r.pruned_by_key_stats > 0 for r in rows)
