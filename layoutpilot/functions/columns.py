"""The method's formulas as plain Column functions: composed of built-ins, so they stay in generated code."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from layoutpilot.config import DEFAULT


def combined_sigma(sigmas: Column) -> Column:
    """Selectivity of several predicates: ascending, the k-th to the power 1/k, multiplied."""
    ordered = F.array_sort(sigmas)
    powered = F.transform(ordered, lambda s, i: F.pow(s, F.lit(1.0) / (i + 1)))
    return F.aggregate(powered, F.lit(1.0), lambda a, x: a * x)


def or_sigma(sigmas: Column) -> Column:
    """Selectivity of alternatives, taken as independent."""
    return F.lit(1.0) - F.aggregate(sigmas, F.lit(1.0), lambda a, s: a * (F.lit(1.0) - s))


def prune_rate(pruned: Column, read: Column) -> Column:
    """Pruned files over all files; 0 where there were none."""
    return F.coalesce(F.try_divide(pruned, pruned + read), F.lit(0.0))


def correction(verified: Column, est: Column, n_scans: Column, bound: float = DEFAULT.delta_bound) -> Column:
    """Signed bias of the estimate for one scan, within the bound."""
    raw = F.try_divide(verified - est, n_scans)
    return F.greatest(F.lit(-bound), F.least(F.lit(bound), F.coalesce(raw, F.lit(0.0))))


def adjusted(est: Column, delta: Column, n_now: Column) -> Column:
    return est + F.coalesce(delta, F.lit(0.0)) * n_now


def growth_bar(n_changes: Column, alpha: float = DEFAULT.alpha, mode: str = "floored") -> Column:
    """How far a key must be ahead after so many changes; "literal" as the formula reads, "floored" at least one table scan."""
    bar = F.pow(F.lit(alpha), n_changes) - 1
    return F.greatest(F.lit(1.0), bar) if mode == "floored" else bar


def passes_growth(new: Column, current: Column, n_changes: Column, alpha: float = DEFAULT.alpha, mode: str = "floored") -> Column:
    return new >= current + growth_bar(n_changes, alpha, mode)


def margin(current: Column, best_possible: Column | None = None, theta: float = DEFAULT.theta) -> Column:
    """The relative bar; with headroom (what the best layout could save) it softens while the current key saves little."""
    if best_possible is None:
        return F.lit(theta)
    return F.lit(1.0) + F.lit(theta - 1) * F.least(F.lit(1.0), F.coalesce(F.try_divide(current, best_possible), F.lit(1.0)))


def passes_margin(new: Column, current: Column, best_possible: Column | None = None, theta: float = DEFAULT.theta) -> Column:
    return new >= margin(current, best_possible, theta) * current


def write_cost(share: Column, reads: float = DEFAULT.rewrite_reads) -> Column:
    """Cost, in reads of the whole table, of rewriting a share of it."""
    return F.lit(reads) * share


def write_intensity(bytes_written: Column, table_bytes: Column, scans: Column) -> Column:
    """Share of the table written for each scan that could use a key; infinite where it is written and never scanned."""
    return F.when((scans == 0) & (bytes_written > 0), F.lit(float("inf"))).otherwise(F.coalesce(F.try_divide(bytes_written / table_bytes, scans), F.lit(0.0)))


def query_signature(sql: Column) -> Column:
    """Hash of a statement without its literals, case and spacing."""
    bare = F.regexp_replace(sql, r"'([^']|'')*'", "?")
    bare = F.regexp_replace(bare, r"\b[0-9]+(\.[0-9]+)?\b", "?")
    bare = F.regexp_replace(F.lower(F.trim(bare)), r"\s+", " ")
    return F.md5(F.regexp_replace(bare, r"\((\s*\?\s*,?)+\)", "(?)"))


_SIDES = {"l": ("lo_l", "hi_l"), "d": ("lo_d", "hi_d"), "s": ("lo_s", "hi_s")}


def may_match(a, f) -> Column:
    """Whether a file with statistics ``f`` may hold a row that satisfies atom ``a`` (both: name -> Column).

    Unknown statistics and operations never skip; NaN sorts above all numbers, so a file with NaN has no upper bound.
    """

    def inside(lo: str, hi: str, nan: bool) -> Column:
        low = a(lo).isNull() | f(hi).isNull() | (f(hi) > a(lo)) | ((f(hi) == a(lo)) & a("lo_incl"))
        high = a(hi).isNull() | f(lo).isNull() | (f(lo) < a(hi)) | ((f(lo) == a(hi)) & a("hi_incl"))
        return ((low | f("has_nan")) if nan else low) & high

    some = f("row_count") > f("null_count")
    overlap = F.when(a("type_class") == "l", inside("lo_l", "hi_l", False)).when(a("type_class") == "d", inside("lo_d", "hi_d", True)).when(a("type_class") == "s", inside("lo_s", "hi_s", False)).otherwise(F.lit(True))
    only = F.coalesce((f("lo_l") == a("lo_l")) & (f("hi_l") == a("lo_l")), F.lit(False)) | F.coalesce((f("lo_s") == a("lo_s")) & (f("hi_s") == a("lo_s")), F.lit(False))
    only = only | F.coalesce((f("lo_d") == a("lo_d")) & (f("hi_d") == a("lo_d")) & ~f("has_nan"), F.lit(False))
    return (
        F.when(a("op") == "range", some & overlap)
        .when(a("op") == "is_null", f("null_count") > 0)
        .when(a("op") == "not_null", some)
        .when(a("op") == "not_equal", some & ~only)
        .otherwise(F.lit(True))
    )
