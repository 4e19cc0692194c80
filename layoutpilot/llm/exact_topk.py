"""Exact top-k inner products by no-random-access aggregation over sorted lists.

In a shard of candidates every dimension is a list sorted by value. A query reads a list from the top where its weight is
positive, from the bottom where it is negative, some more of all lists in each round. For every candidate it keeps what was
read of its score, and two bounds on the rest: each unread entry lies between the list's present head and its end, and
the unread entries together cannot pass the product of the unread norms (the norm of a candidate less its
read entries; Cauchy and Schwarz). The k-th best lower bound, or the k-th score of the shards read before, is the bar.
A query stops as soon as few candidates (``OPEN``) can still reach the bar: outsiders cannot qualify, and the scores of those
few are resolved. A query that could not even reach its bar with every list's head is done with the shard unread.

Many queries are read together, so the sums over read and unread entries are matrix products of masks. A task holds one block of
candidates, in shards, and one block of queries; both are sized by memory, so a vector is copied once for some
16,000 queries and a query once for some 32,000 vectors. The best k of the blocks meet per query.

Defined results: vectors that are null or hold null or non-finite components take no part; shorter vectors count as
padded with zeros; rows with the query's vec_id are its own; ties go to the smaller vec_id; fewer than k candidates give
fewer rows; repeated rows are candidates each; empty tables give an empty result; other columns are not read. Products are
exact while |score| < 2**53.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from layoutpilot.llm.common import table, written

#: Vectors of a block, of a shard within it, and of the queries of a task and those read together.
CANDIDATES, SHARD, QUERIES, TOGETHER = 32_768, 4096, 16_384, 256
#: Share of each list that has been read at the end of each round; the last round ends the lists.
ROUNDS = (0.1, 0.25, 0.4, 0.5, 0.6, 0.7, 0.8, 0.9, 1.0)
#: A query stops when so many candidates of a shard, or this share of it, may still qualify.
OPEN, OPEN_SHARE = 32, 0.03
_OUT = "query_id long, vec_id long, score long"


def integer_vectors(df: DataFrame, id_col: str = "vec_id", vector_col: str = "embedding", scale: int = 1024) -> DataFrame:
    """(vec_id, v) with v = floor(scale * x) of the vectors that take part."""
    x = F.transform(vector_col, lambda e: e.cast("double"))
    fine = F.forall(x, lambda e: e.isNotNull() & ~F.isnan(e) & (F.abs(e) < F.lit(float("inf"))))
    ok = df.where(F.col(vector_col).isNotNull() & F.col(id_col).isNotNull()).where(F.coalesce(fine, F.lit(False)))
    return ok.select(F.col(id_col).cast("long").alias("vec_id"), F.transform(x, lambda e: F.floor(e * scale)).alias("v"))


def _matrix(t: pa.Table, width: int) -> np.ndarray:
    col = t.column("v").combine_chunks()
    lengths = col.value_lengths().to_numpy(zero_copy_only=False).astype(np.int64)
    flat = col.flatten().to_numpy(zero_copy_only=False).astype(np.float64)
    out = np.zeros((len(lengths), width))
    out[np.repeat(np.arange(len(lengths)), lengths), np.arange(len(flat)) - np.repeat(np.cumsum(lengths) - lengths, lengths)] = flat
    return out


class Lists:
    """The sorted lists of a shard of candidates."""

    def __init__(self, x: np.ndarray, ids: np.ndarray):
        self.x, self.ids = x, ids
        order = np.argsort(-x, axis=0, kind="stable")
        self.rank = np.empty(x.shape, np.int32)
        np.put_along_axis(self.rank, order, np.arange(len(x), dtype=np.int32)[:, None], axis=0)
        self.falling = np.take_along_axis(x, order, axis=0)
        self.square = x * x


def read_lists(lists: Lists, q: np.ndarray, q_ids: np.ndarray, k: int, bar: np.ndarray) -> tuple[list[tuple[np.ndarray, np.ndarray]], np.ndarray]:
    """For each query the (ids, scores) of the shard's candidates that may be among its best k, itself aside, and the share of the lists read.

    ``bar`` is a score that k candidates of other shards are known to reach (minus infinity if none)."""
    x, ids, rank, falling = lists.x, lists.ids, lists.rank, lists.falling
    n = len(x)
    up, down = np.maximum(q, 0), np.minimum(q, 0)
    own = q_ids[:, None] == ids[None, :]
    out: list = [(np.empty(0, np.int64), np.empty(0, np.int64))] * len(q)
    share_read = np.zeros(len(q))
    # with nothing read every candidate is bounded by the heads and by the norms
    most = np.minimum(up @ falling[0] + down @ falling[-1], np.linalg.norm(q, axis=1) * np.sqrt(lists.square.sum(axis=1).max()) + 0.5)
    live = np.flatnonzero(most >= bar)
    few = max(k, OPEN, int(n * OPEN_SHARE))
    for share in ROUNDS:
        if not len(live):
            break
        depth = min(n, int(np.ceil(n * share)))
        share_read[live] = depth / n
        u, d = up[live], down[live]
        top, low = rank < depth, rank >= n - depth
        known = u @ (x * top).T + d @ (x * low).T
        if depth < n:
            top, low = (~top).astype(float), (~low).astype(float)
            # unread weights and entries, squared
            rest = ((u * u) @ top.T + (d * d) @ low.T) * ((u > 0).astype(float) @ (lists.square * top).T + (d < 0).astype(float) @ (lists.square * low).T)
            spread = np.sqrt(np.maximum(rest, 0)) + 0.5
            upper = known + np.minimum((u * falling[depth - 1]) @ top.T + (d * falling[n - depth]) @ low.T, spread)
            lower = known + np.maximum((u * falling[-1]) @ top.T + (d * falling[0]) @ low.T, -spread)
        else:
            upper = lower = known
        lower = np.where(own[live], -np.inf, lower)
        least = np.partition(lower, -k, axis=1)[:, -k] if n >= k else np.full(len(live), -np.inf)
        bar[live] = np.maximum(bar[live], least)
        can = (upper >= bar[live][:, None]) & ~own[live]
        done = (can.sum(axis=1) <= few) | (depth == n)
        for i in np.flatnonzero(done):
            at = np.flatnonzero(can[i])
            score = x[at] @ q[live[i]]
            best = np.lexsort((ids[at], -score))[:k]
            out[live[i]] = ids[at][best], score[best].astype(np.int64)
        live = live[~done]
    return out, share_read


def best_of_block(x: np.ndarray, ids: np.ndarray, q: np.ndarray, q_ids: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(query, vec_id, score) of the best k of a block for each query, and the share of lists read by (shard, query)."""
    shards = [Lists(x[a : a + SHARD], ids[a : a + SHARD]) for a in range(0, len(x), SHARD)]
    cols: list[list[np.ndarray]] = [[], [], []]
    shares = np.zeros((len(shards), len(q)))
    for a in range(0, len(q), TOGETHER):
        part, names = q[a : a + TOGETHER], q_ids[a : a + TOGETHER]
        bar = np.full(len(part), -np.inf)
        best = [(np.empty(0, np.int64), np.empty(0, np.int64))] * len(part)
        for s, lists in enumerate(shards):
            found, shares[s, a : a + TOGETHER] = read_lists(lists, part, names, k, bar)
            for i, (got, score) in enumerate(found):
                got, score = np.append(best[i][0], got), np.append(best[i][1], score)
                turn = np.lexsort((got, -score))[:k]
                best[i] = got[turn], score[turn]
                bar[i] = best[i][1][-1] if len(turn) == k else -np.inf
        for name, (got, score) in zip(names, best, strict=True):
            for c, v in zip(cols, (np.full(len(got), name), got, score), strict=True):
                c.append(v)
    joined = [np.concatenate(c).astype(np.int64) if c else np.empty(0, np.int64) for c in cols]
    return joined[0], joined[1], joined[2], shares


def _block_task(k: int):
    def run(cands: pa.Table, queries: pa.Table) -> pa.Table:
        cols = [np.empty(0, np.int64)] * 3
        if cands.num_rows and queries.num_rows:
            import pyarrow.compute as pc

            width = max(1, *(pc.max(pc.list_value_length(t.column("v"))).as_py() or 0 for t in (cands, queries)))
            # by id, so that a lost task's rerun reads the same shards
            cands, queries = cands.sort_by("vec_id"), queries.sort_by("query_id")
            *cols, _ = best_of_block(_matrix(cands, width), cands.column("vec_id").to_numpy(), _matrix(queries, width), queries.column("query_id").to_numpy(), k)
        return pa.table(dict(zip(("query_id", "vec_id", "score"), cols, strict=True)))

    return run


def exact_top_k(vectors: DataFrame, every: int = 100, k: int = 10) -> DataFrame:
    """query_id, rank, vec_id, score over (vec_id, v); queries are the vectors whose id is divisible by ``every``."""
    vectors = written(vectors, "topk-vectors")
    queries = vectors.where(F.col("vec_id") % every == 0)
    n, m = vectors.count(), queries.count()
    # blocks as large as memory allows, unless that would leave executors without work
    blocks, groups = max(1, -(-n // CANDIDATES), min(vectors.sparkSession.sparkContext.defaultParallelism, -(-n // SHARD))), max(1, -(-m // QUERIES))
    deal = lambda parts: F.pmod(F.xxhash64("vec_id", "v"), F.lit(parts)).cast("int")
    span = lambda parts: F.explode(F.sequence(F.lit(0), F.lit(parts - 1)))
    left = vectors.select("vec_id", "v", deal(blocks).alias("cb"), span(groups).alias("qb"))
    right = queries.select(F.col("vec_id").alias("query_id"), "v", deal(groups).alias("qb"), span(blocks).alias("cb"))
    best = left.groupBy("cb", "qb").cogroup(right.groupBy("cb", "qb")).applyInArrow(_block_task(k), _OUT)
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return best.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def op10(spark, sf_dir):
    return exact_top_k(integer_vectors(table(spark, sf_dir, "embeddings")))


ORACLE = """
WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(1024 * CAST(x AS DOUBLE)) AS DOUBLE)) AS e FROM embeddings
  WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (SELECT q.vec_id AS query_id, c.vec_id, CAST(list_inner_product(q.e, c.e) AS BIGINT) AS score FROM v q JOIN v c ON q.vec_id % 100 = 0 AND c.vec_id <> q.vec_id),
r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM s)
SELECT query_id, CAST(rank AS INTEGER) AS rank, vec_id, score FROM r WHERE rank <= 10
"""
