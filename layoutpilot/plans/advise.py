"""The whole proposal and verification for one table and a list of scans, whatever its columns."""

from __future__ import annotations

import datetime

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from layoutpilot.config import DEFAULT, Config
from layoutpilot.model.schemas import ATOM
from layoutpilot.operators import benefit, layouts, replay, selectivity
from layoutpilot.plans.predicates import Atom, NormalForm, prefix_bounds


def kind_of(dtype: T.DataType) -> str | None:
    """Type class of a column: l, d or s; None if files cannot be skipped on it (arrays, maps, variants)."""
    if isinstance(dtype, (T.ByteType, T.ShortType, T.IntegerType, T.LongType, T.DateType, T.TimestampType, T.TimestampNTZType, T.BooleanType)):
        return "l"
    if isinstance(dtype, (T.FloatType, T.DoubleType, T.DecimalType)):
        return "d"
    return "s" if isinstance(dtype, T.StringType) else None


def encoded(name: str, dtype: T.DataType) -> Column:
    """The column in its class: times as microseconds since 1970, whatever the zone; the rest as it is."""
    c = F.col(name)
    if isinstance(dtype, T.DateType):
        return F.datediff(c, F.lit("1970-01-01").cast("date")).cast("long") * 86_400_000_000
    if isinstance(dtype, T.TimestampNTZType):
        day = F.datediff(F.to_date(c), F.lit("1970-01-01").cast("date")).cast("long")
        in_day = F.hour(c) * 3600 + F.minute(c) * 60
        return day * 86_400_000_000 + in_day.cast("long") * 1_000_000 + (F.extract(F.lit("SECOND"), c) * 1_000_000).cast("long")
    if isinstance(dtype, T.TimestampType):
        return F.unix_micros(c)
    if isinstance(dtype, T.BooleanType):
        return c.cast("long")
    return c


def _micros(x):
    if isinstance(x, datetime.datetime):
        return int((x - datetime.datetime(1970, 1, 1)) / datetime.timedelta(microseconds=1))
    if isinstance(x, datetime.date):
        return (x - datetime.date(1970, 1, 1)).days * 86_400_000_000
    return int(x) if isinstance(x, bool) else x


def atom_rows(form: NormalForm, kinds: dict[str, str]) -> list[dict]:
    """Rows of the atom schema; lists become alternatives, prefixes ranges, unknown columns opaque."""
    out = []
    for no, clause in enumerate(form.clauses):
        flat: list[Atom] = []
        for a in clause:
            if a.op == "in_set" and 0 < len(a.values) <= 1000:
                flat += [Atom(a.path, "range", v, v) for v in a.values]
            elif a.op == "in_set" and a.values:
                flat.append(Atom(a.path, "range", min(a.values), max(a.values)))
            elif a.op == "prefix":
                flat.append(Atom(a.path, "range", *prefix_bounds(a.lo), True, False))
            else:
                flat.append(a)
        for k, a in enumerate(flat):
            kind = kinds.get(a.path)
            row = dict.fromkeys((f.name for f in ATOM.fields), None)
            row |= {"clause_no": no, "atom_no": k, "path": a.path, "type_class": kind or "s", "op": a.op if kind else "opaque", "lo_incl": a.lo_incl, "hi_incl": a.hi_incl, "origin": "static"}
            if kind and a.op in ("range", "not_equal"):
                cast = {"l": int, "d": float, "s": str}[kind]
                lo, hi = _micros(a.lo), _micros(a.lo if a.op == "not_equal" else a.hi)
                row |= {f"lo_{kind}": None if lo is None else cast(lo), f"hi_{kind}": None if hi is None else cast(hi)}
            out.append(row)
    return out


def advise(table: DataFrame, forms: list[NormalForm], tie: list[str], config: Config = DEFAULT, leaves: int = 64, extra_keys: tuple[str, ...] = ()) -> DataFrame:
    """(key_id, est, verified, n_scans) of the candidates and of ``extra_keys``, with the stored order under "stored".

    One table a call; what comes to the driver is the bounded tree samples."""
    spark = table.sparkSession
    kinds = {f.name: k for f in table.schema.fields if (k := kind_of(f.dataType))}
    rows = [(f"q{i}", 1, 1.0, atom_rows(f, kinds)) for i, f in enumerate(forms) if f.clauses]
    schema = T.StructType([T.StructField("pred", T.StringType()), T.StructField("n", T.LongType()), T.StructField("w", T.DoubleType()), T.StructField("atoms", T.ArrayType(ATOM))])
    preds = spark.createDataFrame(rows, schema)
    used = sorted({a["path"] for r in rows for a in r[3] if a["op"] != "opaque"} | {c for k in extra_keys for c in k.split(",")})
    columns = {c: encoded(c, table.schema[c].dataType) for c in used}
    sigmas = selectivity.sigma_exact(preds, selectivity.value_counts(table, columns, kinds)).persist()
    single = benefit.benefit_single(preds, sigmas)
    keys = benefit.enumerate_keys(single, max_cols=config.max_cols, pool=config.pool)
    est = benefit.benefit_keys(preds, sigmas, keys)
    top = [r.key_id for r in est.orderBy(F.desc("est"), F.size(F.split("key_id", ",")), "key_id").limit(config.top_k).collect()]
    stats = layouts.file_stats(layouts.arrival(table, max(1, -(-table.count() // leaves))), columns, kinds, "stored")
    for key_id in dict.fromkeys([*top, *extra_keys]):
        key = key_id.split(",")
        stats = stats.unionByName(layouts.file_stats(layouts.kd_value(table, key, tie, leaves, min_rows=4), columns, kinds, key_id))
    got = replay.verified_benefit(preds, replay.replay(preds, stats)).withColumnRenamed("layout_id", "key_id")
    return got.join(est, "key_id", "left").select("key_id", "est", "verified", "n_scans")


#: What experts chose on the benchmark's tables; one table has no expert key.
EXPERT = {"lineitem": "l_shipdate", "orders": "o_orderdate", "customer": "c_mktsegment", "part": None}
PREFIX = {"l": "lineitem", "o": "orders", "c": "customer", "p": "part", "s": "supplier", "n": "nation", "r": "region"}


def benchmark_scans(spark, sf_dir: str, texts: dict[str, str]) -> dict[str, list[NormalForm]]:
    """Scans per table, captured from the optimised plans of the benchmark's queries."""
    from layoutpilot.plans.capture import capture_scans
    from layoutpilot.registry import TABLES, load

    out: dict[str, list[NormalForm]] = {}
    for text in texts.values():
        used = [t for t in TABLES if "{" + t + "}" in text]
        for scan in capture_scans(spark.sql(text, **{t: load(spark, sf_dir, t) for t in used})):
            name = PREFIX.get(scan.columns[0].split("_")[0]) if scan.columns else None
            form = NormalForm([c for c in scan.form.clauses if any(a.op != "not_null" for a in c)])
            if name:
                out.setdefault(name, []).append(form)
    return out
