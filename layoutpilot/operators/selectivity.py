"""Selectivity of atoms: exact, from column statistics, from equi-height bins, and by fixed defaults.

Exact ones come from one pass: the bounds that predicates name cut each column into bins, and only the counts of bins are
shuffled (``sigma_once``). Where predicates name too many bounds for that, the table is aggregated to value counts instead.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from layoutpilot.functions.columns import or_sigma
from layoutpilot.operators import value_trees

#: Rows of a side that may be broadcast without a look at its bytes (atoms are under 300 bytes each).
SMALL_ROWS = 200_000
#: Choices of this library: selectivities where there are no statistics.
DEFAULTS = {"equal": 0.05, "one_sided": 0.33, "two_sided": 0.15, "is_null": 0.05, "not_null": 0.95, "not_equal": 0.95, "opaque": 1.0}


def checked_small(df: DataFrame, rows: int = SMALL_ROWS) -> DataFrame:
    """``df`` with a broadcast hint if it has at most so many rows; otherwise as it is, for a shuffled join."""
    return F.broadcast(df) if df.limit(rows + 1).count() <= rows else df


def long_values(table: DataFrame, columns: dict[str, Column], kinds: dict[str, str], *keep: str) -> DataFrame:
    """One row for each row and column: path, type_class and the value in the member of its class."""

    def one(path: str) -> Column:
        kind = kinds[path]
        member = lambda k, t: (columns[path] if kind == k else F.lit(None)).cast(t)
        return F.struct(F.lit(path).alias("path"), F.lit(kind).alias("type_class"), member("l", "long").alias("v_l"), member("d", "double").alias("v_d"), member("s", "string").alias("v_s"))

    return table.select(*keep, F.explode(F.array(*[one(p) for p in columns])).alias("x")).select(*keep, "x.*")


def value_counts(table: DataFrame, columns: dict[str, Column], kinds: dict[str, str]) -> DataFrame:
    return long_values(table, columns, kinds).groupBy("path", "type_class", "v_l", "v_d", "v_s").agg(F.count("*").alias("c"))


def value_matches(a, v: str = "v") -> Column:
    """Whether a value row satisfies an atom (a: name -> Column)."""

    def inside(kind: str) -> Column:
        x, lo, hi = F.col(f"{v}_{kind}"), a(f"lo_{kind}"), a(f"hi_{kind}")
        return (lo.isNull() | (x > lo) | ((x == lo) & a("lo_incl"))) & (hi.isNull() | (x < hi) | ((x == hi) & a("hi_incl")))

    by_kind = F.when(a("type_class") == "l", inside("l")).when(a("type_class") == "d", inside("d")).otherwise(inside("s"))
    null = F.col(f"{v}_l").isNull() & F.col(f"{v}_d").isNull() & F.col(f"{v}_s").isNull()
    return F.coalesce(F.when(a("op") == "range", by_kind).when(a("op") == "is_null", null).when(a("op") == "not_null", ~null).when(a("op") == "not_equal", ~by_kind), F.lit(False))


def sigma_exact(preds: DataFrame, counts: DataFrame) -> DataFrame:
    """(pred, path, sigma) for the prunable atoms of predicates (pred, atoms): matching rows over all rows."""
    atoms = preds.select("pred", F.explode("atoms").alias("a")).where("a.op <> 'opaque'").select("pred", "a.*").distinct()
    joined = counts.join(checked_small(atoms.withColumnRenamed("type_class", "kind")), "path")
    hit = value_matches(lambda n: F.col("kind" if n == "type_class" else n))
    per_atom = joined.groupBy("pred", "path", "clause_no", "atom_no").agg((F.sum(F.when(hit, F.col("c")).otherwise(0)) / F.sum("c")).alias("s"))
    per_clause = per_atom.groupBy("pred", "path", "clause_no").agg(or_sigma(F.sort_array(F.collect_list("s"))).alias("s"))
    return per_clause.groupBy("pred", "path").agg(F.min("s").alias("sigma"))


#: Distinct bounds up to which a column is cut into bins by one expression.
BOUNDS = 4000


def _bin_of(x: Column, bounds: list, lo: int, hi: int) -> Column:
    """2k for a value between bounds k - 1 and k, 2k + 1 for bound k itself, by halving."""
    if lo == hi:
        return F.lit(2 * lo)
    mid = (lo + hi) // 2
    return F.when(x < F.lit(bounds[mid]), _bin_of(x, bounds, lo, mid)).when(x == F.lit(bounds[mid]), F.lit(2 * mid + 1)).otherwise(_bin_of(x, bounds, mid + 1, hi))


def sigma_once(preds: DataFrame, table: DataFrame, columns: dict[str, Column], kinds: dict[str, str]) -> DataFrame:
    """(pred, path, sigma) as ``sigma_exact`` gives it, from one pass over the table that shuffles a few counts of bins."""
    atoms = preds.select("pred", F.explode("atoms").alias("a")).where("a.op <> 'opaque'").select("pred", "a.*").distinct()
    rows = [r for r in atoms.limit(BOUNDS + 1).collect() if r.path in columns]
    bounds: dict[str, list] = {}
    for r in rows:
        k = kinds[r.path]
        bounds.setdefault(r.path, []).extend(x for x in (r[f"lo_{k}"], r[f"hi_{k}"]) if x is not None)
    if len(rows) > BOUNDS:
        return sigma_exact(preds, value_counts(table, columns, kinds))
    schema = "pred string, path string, clause_no int, atom_no int, op string, least int, most int"
    asked, spans = [], {p: sorted(set(b)) for p, b in bounds.items()}
    for r in rows:
        own, k = spans[r.path], kinds[r.path]
        lo, hi = r[f"lo_{k}"], r[f"hi_{k}"]
        least = 0 if lo is None else 2 * own.index(lo) + (1 if r.lo_incl else 2)
        most = 2 * len(own) if hi is None else 2 * own.index(hi) + (1 if r.hi_incl else 0)
        asked.append((r.pred, r.path, r.clause_no, r.atom_no, r.op, least, most))
    placed = [F.struct(F.lit(p).alias("path"), F.when(columns[p].isNull(), F.lit(-1)).otherwise(_bin_of(columns[p], b, 0, len(b))).alias("bin")) for p, b in spans.items()]
    if not placed:
        return preds.sparkSession.createDataFrame([], "pred string, path string, sigma double")
    plain = table.select(*[columns[p].alias(p) for p in spans])
    if all(value_trees.MEMBER.get(plain.schema[p].dataType.typeName()) == kinds[p] and all(x == x for x in b) for p, b in spans.items()):
        bins = value_trees.bound_counts(plain, spans)
    else:
        bins = table.select(F.explode(F.array(*placed)).alias("x")).groupBy("x.path", "x.bin").agg(F.count("*").alias("c"))
    joined = bins.join(checked_small(preds.sparkSession.createDataFrame(asked, schema)), "path")
    some, inside = F.col("bin") >= 0, F.col("bin").between(F.col("least"), F.col("most"))
    hit = F.when(F.col("op") == "is_null", ~some).when(F.col("op") == "not_null", some).when(F.col("op") == "not_equal", some & ~inside).otherwise(some & inside)
    per_atom = joined.groupBy("pred", "path", "clause_no", "atom_no").agg((F.sum(F.when(hit, F.col("c")).otherwise(0)) / F.sum("c")).alias("s"))
    per_clause = per_atom.groupBy("pred", "path", "clause_no").agg(or_sigma(F.sort_array(F.collect_list("s"))).alias("s"))
    return per_clause.groupBy("pred", "path").agg(F.min("s").alias("sigma"))


def column_stats(counts: DataFrame) -> DataFrame:
    null = F.col("v_l").isNull() & F.col("v_d").isNull() & F.col("v_s").isNull()
    return counts.groupBy("path", "type_class").agg(
        F.sum("c").alias("row_count"), F.sum(F.when(null, F.col("c")).otherwise(0)).alias("null_count"), F.sum(F.when(null, 0).otherwise(1)).alias("ndv"),
        F.min("v_l").alias("lo_l"), F.max("v_l").alias("hi_l"), F.min("v_d").alias("lo_d"), F.max("v_d").alias("hi_d"), F.min("v_s").alias("lo_s"), F.max("v_s").alias("hi_s"),
    )


def sigma_default(a) -> Column:
    """By the atom's shape alone."""
    eq = F.coalesce((a("lo_l") == a("hi_l")) | (a("lo_d") == a("hi_d")) | (a("lo_s") == a("hi_s")), F.lit(False))
    lo = a("lo_l").isNotNull() | a("lo_d").isNotNull() | a("lo_s").isNotNull()
    hi = a("hi_l").isNotNull() | a("hi_d").isNotNull() | a("hi_s").isNotNull()
    ranged = F.when(eq, F.lit(DEFAULTS["equal"])).when(lo & hi, F.lit(DEFAULTS["two_sided"])).otherwise(F.lit(DEFAULTS["one_sided"]))
    out = F.when(a("op") == "range", ranged)
    for op in ("is_null", "not_null", "not_equal"):
        out = out.when(a("op") == op, F.lit(DEFAULTS[op]))
    return out.otherwise(F.lit(DEFAULTS["opaque"]))


def sigma_stats(a, s) -> Column:
    """From min, max, distinct and null counts, taking values as evenly spread; defaults where statistics are missing."""
    share_null = F.coalesce(F.try_divide(s("null_count"), s("row_count")), F.lit(0.0))
    eq = F.coalesce((a("lo_l") == a("hi_l")) | (a("lo_d") == a("hi_d")) | (a("lo_s") == a("hi_s")), F.lit(False))
    width = lambda k, one: F.try_divide(F.greatest(F.least(F.coalesce(a(f"hi_{k}"), s(f"hi_{k}")), s(f"hi_{k}")) - F.greatest(F.coalesce(a(f"lo_{k}"), s(f"lo_{k}")), s(f"lo_{k}")), F.lit(0)), s(f"hi_{k}") - s(f"lo_{k}") + F.lit(one))
    ranged = F.when(eq, F.try_divide(F.lit(1.0), s("ndv"))).when(a("type_class") == "l", width("l", 1)).when(a("type_class") == "d", width("d", 0))
    known = F.when(a("op") == "range", ranged * (1 - share_null)).when(a("op") == "is_null", share_null).when(a("op") == "not_null", 1 - share_null)
    known = known.when(a("op") == "not_equal", (1 - share_null) * (1 - F.try_divide(F.lit(1.0), s("ndv"))))
    return F.greatest(F.lit(0.0), F.least(F.lit(1.0), F.coalesce(known, sigma_default(a))))


def bin_edges(table: DataFrame, columns: dict[str, Column], bins: int = 32) -> DataFrame:
    """Equi-height bins of numeric columns as (path, edges), mergeable sketches under the hood."""
    at = [i / bins for i in range(bins + 1)]
    row = table.agg(*[F.percentile_approx(c.cast("double"), at, 10_000).alias(p) for p, c in columns.items()])
    return row.select(F.explode(F.create_map(*[x for p in columns for x in (F.lit(p), F.col(p))])).alias("path", "edges"))


def sigma_hist(lo: Column, hi: Column, edges: Column) -> Column:
    """Share of equi-height bins inside [lo, hi], partial bins by width."""
    below = lambda x: F.aggregate(
        F.zip_with(F.slice(edges, 1, F.size(edges) - 1), F.slice(edges, 2, F.size(edges) - 1), lambda a, b: F.when(x >= b, 1.0).when(x <= a, 0.0).otherwise(F.coalesce(F.try_divide(x - a, b - a), F.lit(0.0)))),
        F.lit(0.0), lambda a, b: a + b,
    ) / (F.size(edges) - 1)
    upper, lower = F.when(hi.isNull(), 1.0).otherwise(below(hi)), F.when(lo.isNull(), 0.0).otherwise(below(lo))
    return F.greatest(F.lit(0.0), upper - lower)
