"""Arrow-batched functions. Their types are read from the annotations, so these must not be postponed."""

import numpy as np
import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, LongType


@F.pandas_udf(LongType())
def pruned_by_bounds(highs: pd.Series, lows: pd.Series, lo: pd.Series, hi: pd.Series, lo_in: pd.Series, hi_in: pd.Series) -> pd.Series:
    """Files outside a range, from the sorted upper and lower bounds of all files."""
    out = []
    for a, b, x, y, xi, yi in zip(highs, lows, lo, hi, lo_in, hi_in):
        n = 0 if pd.isna(x) else int(np.searchsorted(a, x, side="left" if xi else "right"))
        n += 0 if pd.isna(y) else len(b) - int(np.searchsorted(b, y, side="right" if yi else "left"))
        out.append(min(n, len(a)))
    return pd.Series(out)


@F.pandas_udf(DoubleType())
def r2_of(observed: pd.Series, predicted: pd.Series) -> float:
    """R squared against the identity line, as a grouped aggregate."""
    spread = float(((observed - observed.mean()) ** 2).sum())
    return None if spread == 0 else 1 - float(((observed - predicted) ** 2).sum()) / spread


@F.pandas_udf(DoubleType())
def cosine_of(a: pd.Series, b: pd.Series) -> float:
    norm = float(np.sqrt((a * a).sum() * (b * b).sum()))
    return None if norm == 0 else float((a * b).sum()) / norm


def _plain(x: pd.Series) -> np.ndarray:
    """Values to compare: times as datetime64, the rest as pandas has them."""
    return x.to_numpy("datetime64[us]") if x.dtype.kind == "M" else x.to_numpy()


def walked_leaf(tree: list[tuple], key: list[str]) -> Column:
    """The leaf of a row under ``build_tree``, walked level by level for whole batches: for trees of any number of leaves."""
    place = {n: i for i, (n, _, _) in enumerate(tree)}
    dim = np.array([d for _, d, _ in tree])
    leaf = np.array([v if d < 0 else -1 for _, d, v in tree], np.int64)
    left = np.array([place.get(2 * n, 0) for n, _, _ in tree])
    right = np.array([place.get(2 * n + 1, 0) for n, _, _ in tree])
    cuts = {d: pd.Series([v if k == d and v is not None else None for _, k, v in tree]) for d in range(len(key))}
    void = np.array([d >= 0 and v is None for _, d, v in tree])

    @F.pandas_udf(LongType())
    def walk(*cols: pd.Series) -> pd.Series:
        at = np.zeros(len(cols[0]), np.int64)
        while (open_ := np.flatnonzero(dim[at] >= 0)).size:
            for d in np.unique(dim[at[open_]]):
                rows = open_[dim[at[open_]] == d]
                x, node = cols[d].iloc[rows], at[rows]
                below = x.isna().to_numpy()
                cut = cuts[d].iloc[node]
                some = ~below & ~void[node]
                if some.any():
                    a, b = x[some], cut[some]
                    if a.dtype.kind == "M":
                        below[some] = a.to_numpy("datetime64[us]") <= pd.to_datetime(b).to_numpy("datetime64[us]")
                    else:
                        below[some] = a.to_numpy() <= b.to_numpy().astype(a.dtype if a.dtype.kind != "O" else object)
                at[rows] = np.where(below, left[node], right[node])
        return pd.Series(leaf[at])

    return walk(*key)


def ranked_leaf(cuts: dict[int, tuple], key: list[str], tie: list[str], levels: int) -> Column:
    """The leaf of a row under ``rank_tree``: (key column, tie columns) are compared with the cut of the node, whole batches at a time."""
    names = list(dict.fromkeys([*key, *tie]))
    some = next(iter(cuts.values()), None)
    tables = [{c: pd.Series([cuts.get(n, cuts[1])[k] for n in range(1 << level, 2 << level)]) for k, c in enumerate([key[level % len(key)], *tie])} for level in range(levels)] if some else []
    tables = [{c: _plain(v) for c, v in t.items()} for t in tables]

    @F.pandas_udf(LongType())
    def walk(*cols: pd.Series) -> pd.Series:
        have = {c: x.to_numpy("datetime64[us]") if x.dtype.kind == "M" else x.to_numpy() for c, x in zip(names, cols, strict=True)}
        node = np.ones(len(cols[0]), np.int64)
        for level, table in enumerate(tables):
            own, low = node - (1 << level), None
            for c in reversed([key[level % len(key)], *tie]):
                x, v = have[c], table[c][own]
                low = x <= v if low is None else (x < v) | ((x == v) & low)
            node = 2 * node + ~low
        return pd.Series(node - (1 << len(tables)))

    return walk(*names)
