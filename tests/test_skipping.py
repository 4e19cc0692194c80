import datetime
import random

import pytest
from pyspark.sql import functions as F

from layoutpilot.operators import layouts
from layoutpilot.plans.predicates import MOST_CLAUSES, And, Atom, Not, Or, normalise, prefix_bounds
from layoutpilot.sources.manifest import ClusteredTable, prune

KINDS = {"a": "l", "b": "d", "c": "s"}


@pytest.fixture(scope="module")
def rows(spark):
    rnd = random.Random(2)
    data = []
    for i in range(3000):
        a = None if rnd.random() < 0.1 else rnd.choice([rnd.randint(0, 50), 2**53 + rnd.randint(0, 3)])
        b = None if rnd.random() < 0.1 else rnd.choice([float("nan"), float("inf"), -0.0, rnd.uniform(-5, 5)])
        c = None if rnd.random() < 0.1 else rnd.choice(["", "é", "abc", "abd" * 15, "zz\U0010ffff"]) + str(rnd.randint(0, 30))
        data.append((i, a, b, c))
    return spark.createDataFrame(data, "id long, a long, b double, c string").cache()


def random_atom(rnd):
    path = rnd.choice("abc")
    value = {"a": lambda: rnd.choice([rnd.randint(-2, 52), 2**53 + 1]), "b": lambda: rnd.uniform(-6, 6), "c": lambda: rnd.choice(["", "a", "abd1", "é", "zz"]) + rnd.choice(["", "7"])}[path]
    op = rnd.choice(["range", "range", "range", "in_set", "not_equal", "is_null", "not_null", "prefix", "opaque"])
    if op == "range":
        lo, hi = rnd.choice([(value(), None), (None, value()), tuple(sorted((value(), value())))])
        return Atom(path, op, lo, hi, rnd.random() < 0.5, rnd.random() < 0.5)
    if op == "in_set":
        return Atom(path, op, values=tuple(value() for _ in range(rnd.randint(0, 3))))
    if op == "prefix":
        return Atom("c", op, rnd.choice(["a", "abd", "é", "zz\U0010ffff"]))
    return Atom(path, op, value() if op == "not_equal" else None)


def random_tree(rnd, depth=3, opaque=False):
    if depth == 0 or rnd.random() < 0.3:
        while (a := random_atom(rnd)).op == "opaque" and not opaque:
            pass
        return a
    kind = rnd.random()
    if kind < 0.2:
        return Not(random_tree(rnd, depth - 1, False))
    return (And if kind < 0.6 else Or)(tuple(random_tree(rnd, depth - 1, False) for _ in range(rnd.randint(1, 3))))


def raw(e):
    if isinstance(e, Atom):
        return e.column()
    if isinstance(e, Not):
        return ~raw(e.of)
    out = raw(e.of[0])
    for x in e.of[1:]:
        out = (out & raw(x)) if isinstance(e, And) else (out | raw(x))
    return out


def test_normal_form_means_the_same(rows):
    rnd = random.Random(5)
    for _ in range(25):
        tree = random_tree(rnd)
        form = normalise(tree)
        if any(a.op == "opaque" for c in form.clauses for a in c):
            continue
        want, got = (sorted(r.id for r in rows.where(c).select("id").collect()) for c in (raw(tree), form.column()))
        assert want == got, tree


def test_skipped_files_hold_no_match(rows):
    placed = layouts.kd_value(rows, ["a", "c"], ["id"], leaves=24, min_rows=20).cache()
    stats = layouts.file_stats(placed, {k: F.col(k) for k in KINDS}, KINDS, "x").cache()
    rnd, skipped = random.Random(11), 0
    every = {r.file_id for r in placed.select("file_id").distinct().collect()}
    for _ in range(25):
        tree = random_tree(rnd, 2)
        alive = {r.file_id for r in prune(stats, normalise(tree)).collect()}
        need = {r.file_id for r in placed.where(raw(tree)).select("file_id").distinct().collect()}
        assert need <= alive, tree
        skipped += len(every - alive)
    assert skipped > 50


def test_clause_limit_and_windows():
    wide = Or(tuple(And((Atom("a", "range", i, i), Atom("b", "range", 0.0, 1.0))) for i in range(10)))
    form = normalise(wide)
    assert len(form.clauses) == 1 and form.clauses[0][0].op == "opaque" and MOST_CLAUSES == 64
    two = normalise(And((Atom("a", "range", lo=3), Atom("a", "range", hi=9, hi_incl=False), Atom("a", "range", lo=4, lo_incl=False))))
    assert two.clauses == [(Atom("a", "range", 4, 9, False, False),)]


def test_prefix_bounds():
    assert prefix_bounds("ab") == ("ab", "ac")
    assert prefix_bounds("a\U0010ffff") == ("a\U0010ffff", "b")
    assert prefix_bounds("\U0010ffff") == ("\U0010ffff", None)
    assert prefix_bounds("퟿")[1] == ""


def test_clustered_table_epochs(spark, sf, tmp_path):
    li = spark.read.parquet(f"{sf}/lineitem.parquet").select("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_extendedprice", "l_shipdate")
    tie = ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_extendedprice"]
    days = F.datediff(F.to_date("l_shipdate"), F.lit("1970-01-01").cast("date")).cast("long")
    cols, kinds = {"l_partkey": F.col("l_partkey"), "l_shipdate": days}, {"l_partkey": "l", "l_shipdate": "l"}
    t = ClusteredTable(spark, str(tmp_path / "t"))
    old, new = li.where("l_orderkey % 2 = 0"), li.where("l_orderkey % 2 = 1")
    t.append(layouts.kd_value(old, ["l_shipdate"], tie, 8), ["l_shipdate"], cols, kinds)
    first = {r.file_id for r in t.files().collect()}
    t.append(layouts.kd_value(new, ["l_partkey"], tie, 8), ["l_partkey"], cols, kinds)
    assert first < {r.file_id for r in t.files().collect()}  # older epochs stay
    assert [e["key"] for e in t.snapshot()["epochs"]] == [["l_shipdate"], ["l_partkey"]]
    p = And((Atom("l_partkey", "range", 10, 19), Atom("l_shipdate", "range", datetime.datetime(1996, 1, 1), datetime.datetime(1998, 1, 1), True, False)))
    want = li.where("l_partkey BETWEEN 10 AND 19 AND l_shipdate >= TIMESTAMP_NTZ '1996-01-01 00:00:00' AND l_shipdate < TIMESTAMP_NTZ '1998-01-01 00:00:00'")
    assert sorted(t.read(p).select(*tie).collect()) == sorted(want.select(*tie).collect())
    assert t.surviving(normalise(p)).count() < t.files().count()
    with pytest.raises(FileExistsError):
        t._commit([], 0)
    assert t.read(Atom("l_partkey", "range", lo=10**9)).count() == 0


def test_reads_filter_rows_by_the_whole_predicate(spark, tmp_path):
    rows = spark.range(200).select("id", (F.col("id") % 7).alias("b"))
    t = ClusteredTable(spark, str(tmp_path / "wide"))
    t.append(layouts.kd_value(rows, ["id"], ["id"], 4), ["id"], {"id": F.col("id"), "b": F.col("b")}, {"id": "l", "b": "l"})
    ids = lambda p: sorted(r.id for r in t.read(p).collect())
    assert ids(Not(Atom("id", "in_set", values=tuple(range(150))))) == list(range(150, 200))
    wide = Or(tuple(And((Atom("id", "range", i, i), Atom("b", "range", 0, 3))) for i in range(0, 200, 10)))
    assert ids(wide) == [i for i in range(0, 200, 10) if i % 7 <= 3]
    form = normalise(Not(Atom("id", "in_set", values=tuple(range(150)))))
    assert len(form.clauses) == MOST_CLAUSES + 1 and form.clauses[-1][0].op == "opaque"
