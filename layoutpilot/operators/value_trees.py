"""Exact trees by values for several keys at once, from counts that Arrow batches add up where the rows are.

Bounds cut each column into bins. One pass counts the bins of every open node of every key; where the bin that holds a cut has more
than one value, a second pass counts the values of that bin (and of the one before, if the cut may fall back to it). So rows are
neither sorted nor shuffled, and to the driver come a few counts for each node. Any bounds give the same trees.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

#: Member (of a long, a double and a string) in which values of a type are compared.
MEMBER = {"byte": "l", "short": "l", "integer": "l", "long": "l", "date": "l", "timestamp": "l", "timestamp_ntz": "l", "float": "d", "double": "d", "string": "s"}
#: Distinct values up to which each is a bin; beyond, that many quantiles are bounds.
BINS = 4000
QUANTILES = 1000
#: Rows of a packed block, about.
BLOCK = 200_000


def _values(x: pa.Array, member: str):
    """(values to compare as numpy, where they are null); strings are places in ``sorted`` distinct ones, given as third."""
    null = x.is_null().to_numpy(zero_copy_only=False)
    if member == "s":
        coded = x.dictionary_encode()
        words = np.array(coded.dictionary.to_pylist(), object)
        order = np.argsort(words) if len(words) else np.zeros(0, np.int64)
        place = np.empty(len(words) + 1, np.int64)
        place[order] = np.arange(len(words))
        place[-1] = 0
        codes = pc.fill_null(coded.indices, len(words)).to_numpy(zero_copy_only=False)
        return place[codes], null, words[order]
    if member == "l":
        if pa.types.is_date32(x.type):
            x = x.cast(pa.int32())
        return pc.fill_null(x.cast(pa.int64()), 0).to_numpy(zero_copy_only=False), null, None
    x = x.cast(pa.float64())
    null = null | np.isnan(flat := pc.fill_null(x, 0.0).to_numpy(zero_copy_only=False))  # NaN counts as null
    return np.where(null, 0.0, flat), null, None


def _sorted(values: list, member: str) -> np.ndarray:
    return np.array(values, {"l": np.int64, "d": np.float64, "s": object}[member])


def _packed(rows: DataFrame, bounds: dict[str, np.ndarray], whole: set[str], members: dict[str, str]) -> DataFrame:
    """Rows as blocks: for each column the bins of a batch and, unless bins tell the values, the values, as bytes. Numpy takes them
    as they are, so the many passes over them do not turn rows into batches again."""
    names = [*[f"bin {c}" for c in sorted(bounds)], *[f"value {c}" for c in sorted(set(bounds) - whole)]]

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[str, list] = {x: [] for x in names}
        n = 0

        def block():
            return pa.RecordBatch.from_pydict({x: pa.array([np.concatenate(v).tobytes()], pa.binary()) for x, v in held.items()})

        for batch in batches:
            for c, b in bounds.items():
                col = _values(batch.column(c), members[c])
                held[f"bin {c}"].append(_bins(col, b).astype(np.int16))
                if c not in whole:
                    held[f"value {c}"].append(col[0])
            n += batch.num_rows
            if n >= BLOCK:
                yield block()
                held, n = {x: [] for x in names}, 0
        if n:
            yield block()

    return rows.mapInArrow(pack, ", ".join(f"`{x}` binary" for x in names))


def _unpacked(batch: pa.RecordBatch, used: set[str], whole: set[str], members: dict[str, str]) -> Iterator[dict[str, tuple]]:
    """column -> (bins, values), block by block; where bins tell the values they stand for them."""
    for i in range(batch.num_rows):
        out = {}
        for c in used:
            bins = np.frombuffer(batch.column(f"bin {c}")[i].as_buffer(), np.int16)
            out[c] = (bins, bins if c in whole else np.frombuffer(batch.column(f"value {c}")[i].as_buffer(), np.int64 if members[c] == "l" else np.float64))
        yield out


def _reached(cols: dict, key: list[str], cuts: dict[int, tuple], bounds: dict[str, np.ndarray], whole: set[str]) -> np.ndarray:
    """The node of each row under the splits (node -> column's place, cut) found so far."""
    node = np.ones(len(cols[key[0]][0]), np.int16 if max(cuts, default=1) < 1 << 13 else np.int64)
    if not cuts:
        return node
    size = 2 * max(cuts) + 2
    dim, limits, void = np.full(size, -1, np.int16), [], np.zeros(size, bool)
    for d, c in enumerate(key):
        limit = np.zeros(size, cols[c][1].dtype)
        for m, (k, v) in cuts.items():
            if k == d:
                dim[m], void[m] = d, v is None
                limit[m] = 0 if v is None else 1 + np.searchsorted(bounds[c], v) if c in whole else v
        limits.append(limit)
    for _ in range(max(cuts).bit_length()):
        split = dim[node]
        if (split < 0).all():
            break
        after = node
        for d, c in enumerate(key):
            bins, x = cols[c]
            right = (bins > 0) & (void[node] | (x > limits[d][node]))
            after = np.where(split == d, 2 * node + right, after)
        node = after.astype(node.dtype, copy=False)
    return node


def _bins(col: tuple, bounds: np.ndarray) -> np.ndarray:
    """0 for nulls, else one more than the number of bounds below the value."""
    x, null, words = col
    at = np.searchsorted(bounds, x, side="left") if words is None else np.append(np.searchsorted(bounds, words, side="left"), 0)[x]
    return np.where(null, 0, at + 1)


def _counts(blocks: DataFrame, keys, cuts, asked, bounds, whole, members) -> DataFrame:
    """(k, node, bin, n) for the open nodes: asked[k] is node -> column's place."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total: dict[tuple, np.ndarray] = {}
        used = {c for k in asked for c in keys[k]}
        for cols in (x for batch in batches for x in _unpacked(batch, used, whole, members)):
            for k, nodes in asked.items():
                at = _reached(cols, keys[k], cuts[k], bounds, whole)
                for d in set(nodes.values()):
                    c = keys[k][d]
                    own = sorted(n for n, x in nodes.items() if x == d)
                    slot = np.full(max(int(at.max(initial=1)), own[-1]) + 1, -1)
                    wide = len(bounds[c]) + 2
                    slot[own] = np.arange(len(own)) * wide
                    s = slot[at]
                    code = s + cols[c][0]
                    seen = np.bincount(code if (s >= 0).all() else code[s >= 0], minlength=len(own) * wide)
                    total[k, d] = total[k, d] + seen if (k, d) in total else seen
        out = {"k": [], "node": [], "bin": [], "n": []}
        for (k, d), seen in total.items():
            own = np.array(sorted(n for n, x in asked[k].items() if x == d))
            wide = len(bounds[keys[k][d]]) + 2
            some = np.flatnonzero(seen)
            out["k"].append(np.full(len(some), k))
            out["node"].append(own[some // wide])
            out["bin"].append(some % wide)
            out["n"].append(seen[some])
        if total:
            yield pa.RecordBatch.from_pydict({c: pa.array(np.concatenate(v).astype(np.int64), pa.int64()) for c, v in out.items()})

    return blocks.mapInArrow(count, "k long, node long, bin long, n long").groupBy("k", "node", "bin").agg(F.sum("n").alias("n"))


def bound_counts(rows: DataFrame, spans: dict[str, list]) -> DataFrame:
    """(path, bin, c): how many values of each column are null (-1), between bounds k - 1 and k (2k) or bound k itself
    (2k + 1), from one pass of Arrow batches; NaN is above every bound."""
    members = {p: MEMBER[rows.schema[p].dataType.typeName()] for p in spans}
    bounds = {p: _sorted(b, members[p]) for p, b in spans.items()}

    def place(x, b):
        at = np.searchsorted(b, x, side="left")
        same = np.zeros(len(x), bool)
        inner = at < len(b)
        same[inner] = b[at[inner]] == x[inner]
        return 2 * at + same

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = {p: np.zeros(2 * len(b) + 2, np.int64) for p, b in bounds.items()}
        for batch in batches:
            for p, b in bounds.items():
                column = batch.column(p)
                x, empty, words = _values(column, members[p])
                at = place(x, b) if words is None else np.append(place(words, b), 0)[x]
                at = np.where(empty, np.where(column.is_null().to_numpy(zero_copy_only=False), -1, 2 * len(b)), at)
                total[p] += np.bincount(at + 1, minlength=len(total[p]))
        for p, seen in total.items():
            some = np.flatnonzero(seen)
            yield pa.RecordBatch.from_pydict({"path": pa.array([p] * len(some), pa.string()), "bin": pa.array(some - 1, pa.int32()), "c": pa.array(seen[some], pa.int64())})

    return rows.mapInArrow(count, "path string, bin int, c long").groupBy("path", "bin").agg(F.sum("c").alias("c"))


def _held(blocks: DataFrame, keys, cuts, wanted, bounds, whole, members) -> DataFrame:
    """(k, node, v_l, v_d, n): values of some bins of some nodes; wanted[k] is node -> (column's place, bins)."""

    def pick(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        used = {c for k in wanted for c in keys[k]}
        for cols in (x for batch in batches for x in _unpacked(batch, used, whole, members)):
            for k, nodes in wanted.items():
                for c in {keys[k][d] for d, _ in nodes.values()}:
                    own = {n: b for n, (d, b) in nodes.items() if keys[k][d] == c}
                    near = np.zeros(len(bounds[c]) + 2, bool)
                    near[[b for bs in own.values() for b in bs]] = True
                    few = np.flatnonzero(near[cols[c][0]])
                    part = {x: (cols[x][0][few], cols[x][1][few]) for x in keys[k]}
                    at, wide = _reached(part, keys[k], cuts[k], bounds, whole).astype(np.int64), len(bounds[c]) + 2
                    hit = np.isin(at * wide + part[c][0], [n * wide + b for n, bs in own.items() for b in bs])
                    if not hit.any():
                        continue
                    values, place = np.unique(part[c][1][hit], return_inverse=True)
                    pair, n = np.unique(at[hit] * len(values) + place, return_counts=True)
                    value, none = values[pair % len(values)], pa.nulls(len(n))
                    long = members[c] == "l"
                    yield pa.RecordBatch.from_pydict({
                        "k": pa.array(np.full(len(n), k), pa.int64()), "node": pa.array(pair // len(values), pa.int64()),
                        "v_l": pa.array(value, pa.int64()) if long else none.cast(pa.int64()), "v_d": none.cast(pa.float64()) if long else pa.array(value, pa.float64()), "n": pa.array(n, pa.int64()),
                    })

    return blocks.mapInArrow(pick, "k long, node long, v_l long, v_d double, n long").groupBy("k", "node", "v_l", "v_d").agg(F.sum("n").alias("n"))


def _bounds(rows: DataFrame, cols: list[str], members: dict[str, str]) -> tuple[dict[str, np.ndarray], set[str]]:
    """Sorted bounds of each column, and the columns whose bounds are all their values; nothing if a column has many strings."""
    kinds = rows.agg(*[F.approx_count_distinct(c).alias(c) for c in cols]).first()
    out, whole = {}, set()
    plain = lambda c, vs: [_internal(rows, c, v) for v in vs]
    for c in cols:
        if kinds[c] <= BINS * 0.8:
            found = [r[0] for r in rows.select(c).distinct().collect() if r[0] is not None and r[0] == r[0]]
            out[c] = _sorted(sorted(plain(c, found)), members[c])
            whole.add(c)
        elif members[c] == "s":
            return {}, set()
        else:
            x = F.when(~F.isnan(c), F.col(c)) if members[c] == "d" else F.col(c)
            found = rows.agg(F.percentile_approx(x, [i / QUANTILES for i in range(1, QUANTILES)], 10_000)).first()[0] or []
            out[c] = _sorted(sorted(set(plain(c, found))), members[c])
    return out, whole


def _internal(rows: DataFrame, c: str, v):
    kind = rows.schema[c].dataType
    return kind.toInternal(v) if kind.needConversion() else v


def _outer(rows: DataFrame, c: str, v):
    kind = rows.schema[c].dataType
    v = v.item() if isinstance(v, np.generic) else v
    return v if v is None else kind.fromInternal(v) if kind.needConversion() else v


def trees(rows: DataFrame, keys: list[list[str]], leaves: int, min_rows: int) -> list[list[tuple]] | None:
    """For each key the nodes (node, dim, cut) and leaves (node, -1, leaf id) of the tree of all rows; None for columns of many strings."""
    cols = sorted({c for key in keys for c in key})
    members = {c: MEMBER[rows.schema[c].dataType.typeName()] for c in cols}
    rows = rows.select(*cols)
    bounds, whole = _bounds(rows, cols, members)
    cuts: list[dict[int, tuple]] = [{} for _ in keys]
    if not bounds:
        return None
    blocks = _packed(rows, bounds, whole, members).persist()
    open_ = {(k, 1): (leaves, 0, 0) for k in range(len(keys)) if leaves > 1}  # share, depth, dimensions that gave way
    spark = rows.sparkSession
    while open_:
        asked: dict[int, dict[int, int]] = {}
        for (k, n), (_, depth, gave) in open_.items():
            asked.setdefault(k, {})[n] = (depth + gave) % len(keys[k])
        shares = F.broadcast(spark.createDataFrame([(k, n, s, s // 2) for (k, n), (s, _, _) in open_.items()], "k long, node long, share long, half long"))
        by = Window.partitionBy("k", "node")
        hist = _counts(blocks, keys, cuts, asked, bounds, whole, members).join(shares, ["k", "node"])
        hist = hist.withColumns({"all": F.sum("n").over(by), "upto": F.sum("n").over(by.orderBy("bin")), "prev": F.lag("bin").over(by.orderBy("bin"))})
        mid = F.greatest(F.lit(1), F.expr("all * half div share"))
        found = {(r.k, r.node): r for r in hist.withColumn("mid", mid).where((F.col("all") >= 2 * min_rows) & (F.col("upto") >= F.col("mid")) & (F.col("upto") - F.col("n") < F.col("mid"))).collect()}
        wanted: dict[int, dict[int, tuple]] = {}
        targets = []
        for (k, n), r in found.items():
            d, last = asked[k][n], r.upto == r["all"]
            if keys[k][d] not in whole and r.bin > 0:
                wanted.setdefault(k, {})[n] = (d, [b for b in ((r.prev, r.bin) if last else (r.bin,)) if b])
                targets.append((k, n, r.mid, None if last else r.upto - r.n, r["all"]))
        values: dict[tuple, object] = {}
        if targets:  # rows below the counted values: those before the cut's bin, or all that are not counted where it is the last
            below = F.broadcast(spark.createDataFrame(targets, "k long, node long, mid long, start long, all long"))
            order, member = by.orderBy("v_l", "v_d"), F.struct("v_l", "v_d")
            held = _held(blocks, keys, cuts, wanted, bounds, whole, members).join(below, ["k", "node"])
            held = held.withColumns({"to": F.coalesce("start", F.col("all") - F.sum("n").over(by)) + F.sum("n").over(order), "prev": F.lag(member).over(order), "own": member})
            values = {(r.k, r.node): r for r in held.where((F.col("to") >= F.col("mid")) & (F.col("to") - F.col("n") < F.col("mid"))).collect()}
        following = {}
        for (k, n), (share, depth, gave) in open_.items():
            r = found.get((k, n))
            if r is None:
                continue  # too thin: a leaf
            d = asked[k][n]
            c, m = keys[k][d], members[keys[k][d]]
            at = lambda b: None if b == 0 else bounds[c][b - 1]  # noqa: E731, B023
            if c in whole or (k, n) not in values:
                split, cut = r.upto < r["all"] or r.prev is not None, at(r.bin) if r.upto < r["all"] else at(r.prev) if r.prev is not None else None
            else:
                v = values[k, n]
                if v.to < r["all"]:
                    split, cut = True, v.own[f"v_{m}"]
                elif v.prev is not None:
                    split, cut = True, v.prev[f"v_{m}"]
                else:
                    split, cut = r.prev == 0, None  # nulls are the only smaller ones
            if split:
                cuts[k][n] = (d, cut.item() if isinstance(cut, np.generic) else cut)
                following |= {(k, 2 * n): (share // 2, depth + 1, 0), (k, 2 * n + 1): (share - share // 2, depth + 1, 0)}
            elif gave + 1 < len(keys[k]):
                following[k, n] = (share, depth, gave + 1)
        open_ = {at: x for at, x in following.items() if x[0] > 1}
    blocks.unpersist()
    return [_listed(rows, key, own) for key, own in zip(keys, cuts)]


def _listed(rows: DataFrame, key: list[str], cuts: dict[int, tuple]) -> list[tuple]:
    out: list[tuple] = []
    stack, leaf = [1], 0
    while stack:
        n = stack.pop()
        if n in cuts:
            d, v = cuts[n]
            out.append((n, d, _outer(rows, key[d], v)))
            stack += [2 * n + 1, 2 * n]
        else:
            out.append((n, -1, leaf))
            leaf += 1
    return out
