"""Layouts as assignments of rows to files, and the statistics of their files.

``kd_rank`` is the exact tree by ranks, level by level in windows: the twin that SQL can express. ``exact_rank_tree`` finds the
same cuts without sorting the table. ``build_tree`` takes medians of a bounded sample in numpy, values kept together, and rows
are routed by an expression.
"""

from __future__ import annotations

from datetime import datetime

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from layoutpilot.config import DEFAULT
from layoutpilot.functions.vectorised import walked_leaf
from layoutpilot.operators import value_trees
from layoutpilot.operators.selectivity import checked_small, long_values


def with_row_index(table: DataFrame) -> DataFrame:
    """Rows with their place in stored order, from the file's metadata."""
    return table.select("*", F.col("_metadata.row_index").alias("row_index"))


def arrival(table: DataFrame, rows_per_file: int = 1000) -> DataFrame:
    """Chunks of stored order, file by file: places restart in every file, so chunks are numbered within it.

    The list of files is names, not data; the join with it is broadcast only while it is small."""
    rows = table.select("*", F.col("_metadata.row_index").alias("row_index"), F.col("_metadata.file_path").alias("__path"))
    rows = rows.withColumn("file_id", F.floor(F.col("row_index") / rows_per_file).cast("long"))
    if len(table.inputFiles()) > 1:
        files = sorted(r[0] for r in rows.select("__path").distinct().collect())
        places = table.sparkSession.createDataFrame([(f, n << 32) for n, f in enumerate(files)], "__path string, __base long")
        rows = rows.join(checked_small(places), "__path").withColumn("file_id", F.col("__base") + F.col("file_id")).drop("__base")
    return rows.drop("row_index", "__path")


def kd_rank(table: DataFrame, key: list[str], tie: list[str], levels: int = 6, node: str = "file_id") -> DataFrame:
    """2**levels leaves of equal size: each level halves every node by rank on the next column of the key."""
    out = table.withColumn(node, F.lit(0).cast("long"))
    for level in range(levels):
        order = Window.partitionBy(node).orderBy(key[level % len(key)], *tie)
        out = out.withColumn("__half", F.ntile(2).over(order)).withColumn(node, F.col(node) * 2 + F.col("__half") - 1).drop("__half")
    return out


#: Slices of the order in which exact tiles are numbered apart.
SLICES = 64


def bin_of(x: Column, bounds: list, lo: int, hi: int) -> Column:
    """How many of the sorted bounds[lo:hi] are below x, plus lo, by halving."""
    if lo == hi:
        return F.lit(lo)
    mid = (lo + hi) // 2
    return F.when(x <= F.lit(bounds[mid]), bin_of(x, bounds, lo, mid)).otherwise(bin_of(x, bounds, mid + 1, hi))


def with_tile(table: DataFrame, first: Column, tie: list[str], tiles: int, name: str, bounds: list | None = None) -> DataFrame:
    """The exact tile (from 0) of each row in the order of ``first`` and the tie columns, as ntile over all rows would give it.

    Rows are dealt into slices of the order by approximate quantiles of ``first`` (or by ``bounds``) and numbered within their slice;
    the counts of the slices, a few numbers on the driver, complete the ranks. So no task sees more than its slice."""
    table = table.withColumn("__first", first)
    if bounds is None:
        bounds = sorted(set(table.agg(F.percentile_approx("__first", [i / SLICES for i in range(1, SLICES)], 10_000)).first()[0] or []))
    table = table.withColumn("__slice", F.coalesce(bin_of(F.col("__first"), bounds, 0, len(bounds)), F.lit(0)))
    counts = {r["__slice"]: r["n"] for r in table.groupBy("__slice").agg(F.count("*").alias("n")).collect()}
    before, n = [], 0
    for k in range(len(bounds) + 1):
        before.append(n)
        n += counts.get(k, 0)
    rank = F.element_at(F.array(*[F.lit(x).cast("long") for x in before]), F.col("__slice") + 1) + F.row_number().over(Window.partitionBy("__slice").orderBy("__first", *tie)) - 1
    size, larger = divmod(n, tiles)
    wide = larger * (size + 1)  # rows of the first tiles, which hold one more
    tile = F.when(rank < wide, F.floor(rank / (size + 1))).otherwise(larger + F.floor((rank - wide) / max(size, 1)))
    return table.withColumn(name, tile.cast("long")).drop("__first", "__slice")


def by_range(table: DataFrame, column: str, tie: list[str], files: int = 64) -> DataFrame:
    return with_tile(table, F.col(column), tie, files, "file_id")


def at_random(table: DataFrame, tie: list[str], files: int = 64) -> DataFrame:
    order = F.md5(F.concat_ws("-", *[F.floor(c).cast("string") for c in tie]))
    return with_tile(table, order, tie, files, "file_id", [f"{k:02x}" for k in range(4, 256, 4)])


def z_order(table: DataFrame, columns: list[str], tie: list[str], bits: int = 6, files: int = 64) -> DataFrame:
    """Ranks of each column in 2**bits classes, bits interleaved, cut into files of equal size."""
    out = table
    for k, c in enumerate(columns):
        out = with_tile(out, F.col(c), tie, 2**bits, f"__z{k}")
    z: Column = F.lit(0).cast("long")
    for b in range(bits):
        for k in range(len(columns)):
            bit = F.shiftright(F.col(f"__z{k}"), b).bitwiseAND(F.lit(1)).cast("long")
            z = z + F.shiftleft(bit, b * len(columns) + k)
    return with_tile(out, z, tie, files, "file_id").drop(*[f"__z{k}" for k in range(len(columns))])


def file_stats(rows: DataFrame, columns: dict[str, Column], kinds: dict[str, str], layout_id: str | None, only: list[str] | None = None) -> DataFrame:
    """Long-form statistics of each file; NaN is noted apart and kept out of min and max. One pass, partial sums first.

    Without ``layout_id`` the rows carry it, as ``stats_of_trees`` makes them."""
    paths = [p for p in columns if only is None or p in only]
    agg: list[Column] = [F.count("*").alias("__n")]
    for p in paths:
        x = F.when(~F.isnan(columns[p]), columns[p]) if kinds[p] == "d" else columns[p]
        nan = F.coalesce(F.max(F.isnan(columns[p])), F.lit(False)) if kinds[p] == "d" else F.lit(False)
        agg += [F.min(x).alias(f"lo {p}"), F.max(x).alias(f"hi {p}"), F.sum(F.when(columns[p].isNull(), 1).otherwise(0)).alias(f"null {p}"), nan.alias(f"nan {p}")]
    wide = (rows if layout_id is None else rows.withColumn("layout_id", F.lit(layout_id))).groupBy("layout_id", "file_id").agg(*agg)

    def one(p: str) -> Column:
        side = lambda s, k, t: (F.col(f"{s} {p}") if kinds[p] == k else F.lit(None)).cast(t).alias(f"{s}_{k}")
        bounds = [side(s, k, t) for k, t in (("l", "long"), ("d", "double"), ("s", "string")) for s in ("lo", "hi")]
        return F.struct(F.lit(p).alias("path"), F.lit(kinds[p]).alias("type_class"), *bounds, F.col(f"null {p}").cast("long").alias("null_count"), F.col("__n").alias("row_count"), F.col(f"nan {p}").alias("has_nan"))

    return wide.select("layout_id", "file_id", F.explode(F.array(*[one(p) for p in paths])).alias("x")).select("layout_id", "file_id", "x.*")


def target_leaves(table_bytes: int, file_bytes: int, sample_rows: int, min_rows: int = DEFAULT.min_leaf_rows) -> int:
    """As many leaves as the whole table would have files, unless leaves of the sample would be too thin."""
    return max(1, min(-(-table_bytes // file_bytes), sample_rows // min_rows))


def build_tree(sample: pd.DataFrame, key: list[str], leaves: int, min_rows: int = DEFAULT.min_leaf_rows, widest: bool = False) -> list[tuple]:
    """Split nodes (node, dim, cut) and leaves (node, -1, leaf id) of a tree by medians of the sample.

    Values at most the cut go left, so equal values stay together; a dimension with one value gives way to the next; nulls
    count as the smallest. ``widest`` takes the dimension with the largest share of distinct ranks, else they alternate.
    """
    cols = [pd.factorize(sample[c], sort=True)[0].astype(np.int64) for c in key]
    values = [np.array(sorted(sample[c].dropna().unique().tolist()), object) for c in key]
    out: list[tuple] = []
    leaf = 0
    stack = [(1, np.arange(len(sample)), leaves, 0)]
    while stack:
        node, rows, share, depth = stack.pop()
        split = None
        if share > 1 and len(rows) >= 2 * min_rows:
            dims = [(depth + k) % len(key) for k in range(len(key))]
            if widest:
                dims.sort(key=lambda d: -len(np.unique(cols[d][rows])) / max(len(values[d]), 1))
            for d in dims:
                x = cols[d][rows]
                at = int(np.partition(x, (k := min(len(x) - 1, max(0, len(x) * (share // 2) // share - 1))))[k])
                cuts = [c for c in (at, *np.unique(x)[np.unique(x) < at][-1:]) if (x <= c).any() and (x > c).any()]
                if cuts:
                    split = (d, cuts[0], x <= cuts[0])
                    break
        if split is None:
            out.append((node, -1, leaf))
            leaf += 1
            continue
        d, at, left = split
        out.append((node, d, None if at < 0 else values[d][at]))
        stack.append((2 * node + 1, rows[~left], share - share // 2, depth + 1))
        stack.append((2 * node, rows[left], share // 2, depth + 1))
    return out


#: Leaves up to which a row is routed by one expression; beyond, batches walk the tree.
NESTED = 128


def route(tree: list[tuple], key: list[str]) -> Column:
    """The leaf of a row: one nested expression over the key columns, or a vectorised walk where the tree is large."""
    if len(tree) > 2 * NESTED:
        return walked_leaf(tree, key)
    nodes = {n: (d, v) for n, d, v in tree}

    def at(n: int) -> Column:
        d, v = nodes[n]
        if d < 0:
            return F.lit(v).cast("long")
        x = F.col(key[d])
        left = x.isNull() if v is None else (x.isNull() | (x <= F.lit(v)))
        return F.when(left, at(2 * n)).otherwise(at(2 * n + 1))

    return at(1)


def stats_of_trees(rows: DataFrame, leaves: dict[str, Column], columns: dict[str, Column], kinds: dict[str, str]) -> DataFrame:
    """Statistics of many layouts (id -> leaf of a row) from one pass: each row goes to its leaf of every layout inside its
    task, and only sums of leaves are shuffled."""
    placed = F.explode(F.array(*[F.struct(F.lit(k).alias("layout_id"), leaf.cast("long").alias("file_id")) for k, leaf in leaves.items()]))
    return file_stats(rows.withColumn("__leaf", placed).withColumns({"layout_id": F.col("__leaf.layout_id"), "file_id": F.col("__leaf.file_id")}).drop("__leaf"), columns, kinds, None)


def rank_tree(sample: pd.DataFrame, key: list[str], tie: list[str], levels: int = 6) -> dict[int, tuple]:
    """The rank rule of ``kd_rank`` on a bounded sample: for each inner node (1 is the root, then 2n and 2n + 1) the values of
    (key column, tie columns) of the last row that goes left. With the whole table as sample the leaves are those of ``kd_rank``."""
    cuts: dict[int, tuple] = {}
    orders = {c: sample.sort_values([c, *tie], kind="stable").index.to_numpy() for c in dict.fromkeys(key)}
    place = {c: pd.Series(np.arange(len(sample)), index=o).reindex(sample.index).to_numpy() for c, o in orders.items()}
    nodes = {1: np.arange(len(sample))}
    for level in range(levels):
        c, below = key[level % len(key)], {}
        for n, rows in nodes.items():
            rows = rows[np.argsort(place[c][rows], kind="stable")]
            half = -(-len(rows) // 2)
            if len(rows):
                cuts[n] = tuple(sample.iloc[rows[half - 1]][[c, *tie]])
            below |= {2 * n: rows[:half], 2 * n + 1: rows[half:]}
        nodes = below
    return cuts


def _ranked_rows(rows: DataFrame, c: str, tie: list[str], halvings: int) -> dict[int, tuple]:
    """Exact cuts of the next levels below every ``__node`` in the order of (c, tie): counts of values say which value holds a cut,
    and only rows of those values are numbered. Two passes; at most 2**levels rows come to the driver."""
    spark = rows.sparkSession
    order = F.col(c).asc_nulls_last()
    hist = rows.groupBy("__node", c).agg(F.count("*").alias("__n")).persist()
    wanted = []
    for node, size in hist.groupBy("__node").agg(F.sum("__n")).collect():
        spans = {node: (0, size)}
        for _ in range(halvings):
            below = {}
            for m, (start, n) in spans.items():
                half = -(-n // 2)
                if n:
                    wanted.append((node, m, start + half))
                below |= {2 * m: (start, half), 2 * m + 1: (start + half, n - half)}
            spans = below
    targets = spark.createDataFrame(wanted, "__node long, __target long, __rank long")
    upto = F.sum("__n").over(Window.partitionBy("__node").orderBy(order).rowsBetween(Window.unboundedPreceding, 0))
    hit = hist.withColumn("__upto", upto).join(F.broadcast(targets), "__node").where("__rank <= __upto AND __rank > __upto - __n")
    hit = hit.select("__node", c, "__target", (F.col("__rank") - F.col("__upto") + F.col("__n")).alias("__rest"))
    held = F.broadcast(spark.createDataFrame(hit.collect(), hit.schema))
    hist.unpersist()
    inside = rows.join(F.broadcast(held.select("__node", c).distinct()), ["__node", c])
    inside = inside.withColumn("__rest", F.row_number().over(Window.partitionBy("__node", c).orderBy(*[F.col(t).asc_nulls_last() for t in tie])).cast("long"))
    return {r["__target"]: (r[c], *[r[t] for t in tie]) for r in inside.join(held, ["__node", c, "__rest"]).collect()}


def exact_rank_tree(table: DataFrame, key: list[str], tie: list[str], levels: int = 6) -> dict[int, tuple]:
    """The cuts of ``rank_tree`` with all rows as sample, found where the rows are: the leaves are those of ``kd_rank``.

    Levels in a row on one column take one step; between steps the nodes of the rows follow from the cuts found so far."""
    rows = table.select(*dict.fromkeys([*key, *tie])).withColumn("__node", F.lit(1).cast("long"))
    cuts: dict[int, tuple] = {}
    level = 0
    while level < levels:
        c, upto = key[level % len(key)], level + 1
        while upto < levels and key[upto % len(key)] == c:
            upto += 1
        found = _ranked_rows(rows, c, tie, upto - level)
        cuts |= found
        if upto == levels:
            break
        at = [*dict.fromkeys([c, *tie])]
        fields = ", ".join(f"`__c{k}` {table.schema[x].dataType.simpleString()}" for k, x in enumerate(at))
        for depth in range(level, upto):
            own = [(n, *[v[[c, *tie].index(x)] for x in at]) for n, v in found.items() if 1 << depth <= n < 2 << depth]
            bounds = rows.sparkSession.createDataFrame(own, f"__node long, {fields}")
            pair = {x: (F.col(x), F.col(f"__c{k}")) for k, x in enumerate(at)}
            tied = [F.struct(*[pair[x][i].alias(x) for x in tie]) for i in (0, 1)]
            side = (pair[c][0] > pair[c][1]) | ((pair[c][0] == pair[c][1]) & (tied[0] > tied[1]))  # ties are looked at for few rows
            rows = rows.join(F.broadcast(bounds), "__node").withColumn("__node", F.col("__node") * 2 + side.cast("long")).drop(*[f"__c{k}" for k in range(len(at))])
        level = upto
    return cuts


def _node_of(rows: DataFrame, key: list[str], cuts: dict[int, tuple]) -> Column:
    """The node that a row has reached under the splits (node -> dimension, cut) found so far."""

    def at(n: int) -> Column:
        if n not in cuts:
            return F.lit(n).cast("long")
        d, v = cuts[n]
        x = F.col(key[d])
        left = x.isNull() if v is None else (x.isNull() | (x <= (F.lit(str(v)) if isinstance(v, datetime) else F.lit(v)).cast(rows.schema[key[d]].dataType)))
        return F.when(left, at(2 * n)).otherwise(at(2 * n + 1))

    return at(1)


def exact_value_trees(table: DataFrame, keys: list[list[str]], leaves: int, min_rows: int = DEFAULT.min_leaf_rows) -> list[list[tuple]]:
    """The trees of ``build_tree`` with all rows as sample, level by level where the rows are and for all keys in the same passes.

    Keys are packed into blocks once (``value_trees``); columns of many strings, or of types that numpy does not compare, go by counts."""
    if all(table.schema[c].dataType.typeName() in value_trees.MEMBER for key in keys for c in key):
        found = value_trees.trees(table, keys, leaves, min_rows)
        if found is not None:
            return found
    return [_tree_of_counts(table, key, leaves, min_rows) for key in keys]


def exact_value_tree(table: DataFrame, key: list[str], leaves: int, min_rows: int = DEFAULT.min_leaf_rows) -> list[tuple]:
    return exact_value_trees(table, [key], leaves, min_rows)[0]


def _tree_of_counts(table: DataFrame, key: list[str], leaves: int, min_rows: int) -> list[tuple]:
    """The same for any type that can be ordered: rows are folded to counts of their key's values, and each open node sends one row,
    its cut, to the driver."""
    clean = [F.when(~F.isnan(c), F.col(c)).alias(c) if table.schema[c].dataType.typeName() in ("double", "float") else F.col(c) for c in key]
    rows = table.select(*clean).groupBy(*key).agg(F.count("*").alias("__n")).persist()
    cuts: dict[int, tuple] = {}
    open_ = {1: leaves}
    depth = 0
    while open_:
        left = {n: share for n, share in open_.items() if share > 1}
        open_ = {}
        for k in range(len(key)):  # a dimension with one value gives way to the next
            if not left:
                break
            d = (depth + k) % len(key)
            shares = table.sparkSession.createDataFrame([(n, share, share // 2) for n, share in left.items()], "__node long, __share long, __half long")
            hist = rows.withColumn("__node", _node_of(rows, key, cuts)).groupBy("__node", F.col(key[d]).alias("__x")).agg(F.sum("__n").alias("__n")).join(F.broadcast(shares), "__node")
            by = Window.partitionBy("__node")
            order = by.orderBy(F.col("__x").asc_nulls_first())
            hist = hist.withColumns({"__all": F.sum("__n").over(by.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)), "__upto": F.sum("__n").over(order.rowsBetween(Window.unboundedPreceding, 0)), "__prev": F.lag("__x").over(order)})
            mid = F.greatest(F.lit(1), F.expr("__all * __half div __share"))
            at = hist.where((F.col("__all") >= 2 * min_rows) & (F.col("__upto") >= mid) & (F.col("__upto") - F.col("__n") < mid))
            for r in at.collect():
                if r["__upto"] < r["__all"] or r["__upto"] > r["__n"]:
                    n = r["__node"]
                    cuts[n] = (d, r["__x"] if r["__upto"] < r["__all"] else r["__prev"])
                    share = left.pop(n)
                    open_ |= {2 * n: share // 2, 2 * n + 1: share - share // 2}
        depth += 1
    rows.unpersist()
    out: list[tuple] = []
    stack, leaf = [1], 0
    while stack:
        n = stack.pop()
        if n in cuts:
            out.append((n, *cuts[n]))
            stack += [2 * n + 1, 2 * n]
        else:
            out.append((n, -1, leaf))
            leaf += 1
    return out


def bounded_sample(table: DataFrame, key: list[str], tie: list[str], rows: int = 200_000) -> pd.DataFrame:
    """The rows with the least hashes: a uniform, mergeable, repeatable sample of at most ``rows``, key columns only."""
    spot = F.xxhash64(*tie)
    return table.select(*key, spot.alias("__h")).orderBy("__h").limit(rows).select(*key).toPandas()


def kd_value(table: DataFrame, key: list[str], tie: list[str], leaves: int = 64, min_rows: int = DEFAULT.min_leaf_rows, sample_rows: int = 200_000, widest: bool = False) -> DataFrame:
    """The layout of the bounded tree: sample to the driver (its size is capped), rows routed where they are."""
    tree = build_tree(bounded_sample(table, key, tie, sample_rows), key, leaves, min_rows, widest)
    return table.withColumn("file_id", route(tree, key))


__all__ = ["arrival", "at_random", "bin_of", "bounded_sample", "build_tree", "by_range", "exact_rank_tree", "exact_value_tree", "exact_value_trees", "file_stats", "kd_rank", "kd_value", "long_values", "rank_tree", "route", "stats_of_trees", "target_leaves", "with_tile", "z_order"]
