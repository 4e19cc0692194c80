"""A deterministic scan trace of ``lineitem`` from ``events``: one event is one scan.

Every literal is integer or date arithmetic on the event, so SQL can rebuild the trace. ``SQL_*`` are the common table
expressions that do it; ``cte(*names)`` joins them.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from layoutpilot.model.schemas import ATOM
from layoutpilot.registry import load

#: What the three projections of a scan read, and bytes a row of each lineitem column.
PROJECTIONS = (("l_shipdate", "l_extendedprice", "l_discount"), ("l_partkey", "l_quantity"), None)
WIDTHS = {"l_orderkey": 8, "l_partkey": 8, "l_suppkey": 8, "l_linenumber": 4, "l_quantity": 8, "l_extendedprice": 8, "l_discount": 8, "l_tax": 8, "l_returnflag": 1, "l_linestatus": 1, "l_shipdate": 8}
FILTER_COLUMNS = {"l_shipdate": "l", "l_partkey": "l", "l_quantity": "d", "l_discount": "d", "l_returnflag": "s"}
DRIFT = "2024-01-16"


def days(c: Column) -> Column:
    """Days since 1970 of a zone-free time, whatever the session's zone."""
    return F.datediff(F.to_date(c), F.lit("1970-01-01").cast("date")).cast("long")


def scan_trace(events: DataFrame, drift: bool = False) -> DataFrame:
    kind = F.col("event_type")
    if drift:
        late = F.col("ts") >= F.lit(DRIFT).cast("timestamp_ntz")
        kind = F.when(late & (kind == "view"), "click").when(late & (kind == "click"), "view").otherwise(kind)
    return events.select(
        F.col("event_id").alias("scan_id"),
        F.col("ts").alias("scan_ts"),
        (F.col("user_id") % 50).alias("table_id"),
        kind.alias("template"),
        F.get_json_object("props", "$.k").cast("int").alias("k"),
        (F.floor("value") % 10).cast("long").alias("v"),
        (F.col("event_id") % 3).cast("int").alias("projection_no"),
    )


def col_proj(projection: Column, mode: str = "bytes") -> Column:
    """Share of the table that a projection touches, by bytes or by column count."""
    size = (lambda cols: sum(WIDTHS[c] for c in cols) / sum(WIDTHS.values())) if mode == "bytes" else (lambda cols: len(cols) / len(WIDTHS))
    shares = [size(p or tuple(WIDTHS)) for p in PROJECTIONS]
    return F.element_at(F.array(*[F.lit(float(x)) for x in shares]), projection + 1)


def _atom(no: int, path: str, op: str = "range", lo=None, hi=None, lo_incl: bool = True, hi_incl: bool = True) -> Column:
    kind = FILTER_COLUMNS.get(path, "s")
    given = {f"lo_{kind}": lo, f"hi_{kind}": hi, "clause_no": F.lit(no), "atom_no": F.lit(0), "path": F.lit(path), "type_class": F.lit(kind), "op": F.lit(op), "lo_incl": F.lit(lo_incl), "hi_incl": F.lit(hi_incl), "origin": F.lit("static")}
    return F.struct(*[(given[f.name] if given.get(f.name) is not None else F.lit(None)).cast(f.dataType).alias(f.name) for f in ATOM.fields])


def part_step(spark, sf_dir: str) -> DataFrame:
    """One row: one hundredth of the part key's domain."""
    return load(spark, sf_dir, "part").agg(F.greatest(F.lit(1), F.floor(F.count("*") / 100)).cast("long").alias("step"))


def with_atoms(scans: DataFrame, step: DataFrame) -> DataFrame:
    """Scans with their conjunction of atoms and the share their projection touches."""
    k, v, d = F.col("k"), F.col("v"), F.col("step")
    start = F.lit("1995-01-01").cast("date")
    month = lambda n: days(F.add_months(start, n))
    year = lambda y: days(F.make_date(y, F.lit(1), F.lit(1)))
    y = F.lit(1995) + k % 6
    atoms = (
        F.when(F.col("template") == "view", F.array(_atom(0, "l_shipdate", lo=month(k % 80), hi=month(k % 80 + 1), hi_incl=False)))
        .when(F.col("template") == "click", F.array(_atom(0, "l_partkey", lo=k * d, hi=k * d + d - 1)))
        .when(F.col("template") == "purchase", F.array(_atom(0, "l_shipdate", lo=year(y), hi=year(y + 1), hi_incl=False), _atom(1, "l_partkey", lo=v * 10 * d, hi=v * 10 * d + 10 * d - 1)))
        .when(F.col("template") == "signup", F.array(_atom(0, "l_quantity", hi=1 + k % 10, hi_incl=False), _atom(1, "l_discount", hi=F.lit(0.03))))
        .when(k % 2 == 0, F.array(_atom(0, "l_returnflag", lo=F.lit("R"), hi=F.lit("R"))))
        .otherwise(F.array(_atom(0, "l_comment", op="opaque")))
    )
    return scans.crossJoin(F.broadcast(step)).withColumn("atoms", atoms).withColumn("col_proj", col_proj(F.col("projection_no"))).drop("step")


def atom_text(a: Column) -> Column:
    """An atom in canonical words; equal atoms have equal texts."""
    side = lambda n: F.coalesce(a[f"{n}_l"].cast("string"), a[f"{n}_d"].cast("string"), a[f"{n}_s"], F.lit(""))
    return F.concat(a["path"], F.lit(":"), F.when(a["op"] == "range", F.concat(F.when(a["lo_incl"], "[").otherwise("("), side("lo"), F.lit(","), side("hi"), F.when(a["hi_incl"], "]").otherwise(")"))).otherwise(a["op"]))


def folded(scans: DataFrame, *by: str, unit_projection: bool = False) -> DataFrame:
    """Scans with one predicate merged: pred, atoms, n scans and their weight (sum of projected shares). Lossless for all sums over scans."""
    pred = F.array_join(F.array_sort(F.transform("atoms", atom_text)), " & ")
    weight = F.count("*").cast("double") if unit_projection else F.sum("col_proj")
    return scans.withColumn("pred", pred).groupBy(*by, "pred").agg(F.count("*").alias("n"), weight.alias("w"), F.first("atoms").alias("atoms"))


def trace(spark, sf_dir: str, drift: bool = False) -> DataFrame:
    return with_atoms(scan_trace(load(spark, sf_dir, "events"), drift), part_step(spark, sf_dir))


SQL_TRACE = """trace AS (SELECT event_id AS scan_id, ts AS scan_ts, user_id % 50 AS table_id, event_type AS template, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k,
  CAST(floor(value) AS BIGINT) % 10 AS v, CAST(event_id % 3 AS INTEGER) AS projection_no FROM events)"""
SQL_STEP = "step AS (SELECT greatest(1, count(*) // 100) AS d FROM part)"
SQL_ATOMS = """raw AS (SELECT t.*, d, CASE projection_no WHEN 0 THEN CAST(24 AS DOUBLE) / 70 WHEN 1 THEN CAST(16 AS DOUBLE) / 70 ELSE CAST(1 AS DOUBLE) END AS col_proj FROM trace t, step),
atoms AS (
  SELECT scan_id, 0 AS clause_no, 'l_shipdate' AS path, 'l' AS type_class, 'range' AS op, CAST(date_diff('day', DATE '1970-01-01', CAST(DATE '1995-01-01' + to_months(k % 80) AS DATE)) AS BIGINT) AS lo_l,
    CAST(date_diff('day', DATE '1970-01-01', CAST(DATE '1995-01-01' + to_months(k % 80 + 1) AS DATE)) AS BIGINT) AS hi_l, CAST(NULL AS DOUBLE) AS hi_d, CAST(NULL AS VARCHAR) AS lo_s, CAST(NULL AS VARCHAR) AS hi_s, false AS hi_incl FROM raw WHERE template = 'view'
  UNION ALL SELECT scan_id, 0, 'l_partkey', 'l', 'range', k * d, k * d + d - 1, NULL, NULL, NULL, true FROM raw WHERE template = 'click'
  UNION ALL SELECT scan_id, 0, 'l_shipdate', 'l', 'range', date_diff('day', DATE '1970-01-01', make_date(1995 + k % 6, 1, 1)), date_diff('day', DATE '1970-01-01', make_date(1996 + k % 6, 1, 1)), NULL, NULL, NULL, false FROM raw WHERE template = 'purchase'
  UNION ALL SELECT scan_id, 1, 'l_partkey', 'l', 'range', v * 10 * d, v * 10 * d + 10 * d - 1, NULL, NULL, NULL, true FROM raw WHERE template = 'purchase'
  UNION ALL SELECT scan_id, 0, 'l_quantity', 'd', 'range', NULL, NULL, 1 + k % 10, NULL, NULL, false FROM raw WHERE template = 'signup'
  UNION ALL SELECT scan_id, 1, 'l_discount', 'd', 'range', NULL, NULL, 0.03, NULL, NULL, true FROM raw WHERE template = 'signup'
  UNION ALL SELECT scan_id, 0, 'l_returnflag', 's', 'range', NULL, NULL, NULL, 'R', 'R', true FROM raw WHERE template = 'error' AND k % 2 = 0
  UNION ALL SELECT scan_id, 0, 'l_comment', 's', 'opaque', NULL, NULL, NULL, NULL, NULL, true FROM raw WHERE template = 'error' AND k % 2 <> 0)"""
#: Predicates of scans, folded: one row per predicate (and table), and the atoms of each predicate.
SQL_PREDS = """named AS (SELECT scan_id, string_agg(path || ':' || CASE WHEN op = 'range' THEN '[' || coalesce(CAST(lo_l AS VARCHAR), lo_s, '') || ',' ||
   coalesce(CAST(hi_l AS VARCHAR), CAST(hi_d AS VARCHAR), hi_s, '') || CASE WHEN hi_incl THEN ']' ELSE ')' END ELSE op END, ' & ' ORDER BY path) AS pred FROM atoms GROUP BY scan_id),
scans AS (SELECT r.*, pred FROM raw r JOIN named USING (scan_id)),
preds AS (SELECT pred, count(*) AS n, sum(col_proj) AS w, min(scan_id) AS sample_scan FROM scans GROUP BY pred),
fleet AS (SELECT table_id, pred, count(*) AS n, sum(col_proj) AS w FROM scans GROUP BY table_id, pred),
pred_atoms AS (SELECT pred, a.* EXCLUDE (scan_id) FROM preds p JOIN atoms a ON a.scan_id = p.sample_scan)"""
SQL_VALUES = """vals AS (SELECT 'l_shipdate' AS path, CAST(date_diff('day', DATE '1970-01-01', CAST(l_shipdate AS DATE)) AS BIGINT) AS v_l, CAST(NULL AS DOUBLE) AS v_d, CAST(NULL AS VARCHAR) AS v_s FROM lineitem
  UNION ALL SELECT 'l_partkey', l_partkey, NULL, NULL FROM lineitem UNION ALL SELECT 'l_quantity', NULL, l_quantity, NULL FROM lineitem
  UNION ALL SELECT 'l_discount', NULL, l_discount, NULL FROM lineitem UNION ALL SELECT 'l_returnflag', NULL, NULL, l_returnflag FROM lineitem),
counts AS (SELECT path, v_l, v_d, v_s, count(*) AS c FROM vals GROUP BY ALL),
sigmas AS (SELECT pred, path, sum(CASE WHEN (lo_l IS NULL OR v_l >= lo_l) AND (hi_l IS NULL OR v_l < hi_l OR (v_l = hi_l AND hi_incl)) AND (hi_d IS NULL OR v_d < hi_d OR (v_d = hi_d AND hi_incl)) AND (lo_s IS NULL OR v_s = lo_s) THEN c ELSE 0 END) / CAST(sum(c) AS DOUBLE) AS sigma
  FROM pred_atoms JOIN counts USING (path) WHERE op = 'range' GROUP BY pred, path)"""
ALL = {"trace": SQL_TRACE, "step": SQL_STEP, "atoms": SQL_ATOMS, "preds": SQL_PREDS, "sigmas": SQL_VALUES}


def cte(upto: str, *more: str) -> str:
    """WITH clause through the named part, and further parts."""
    names = list(ALL)
    return "WITH " + ",\n".join([*(ALL[n] for n in names[: names.index(upto) + 1]), *more])
