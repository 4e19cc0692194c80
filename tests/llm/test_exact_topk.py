import math

import numpy as np

from layoutpilot.llm.exact_topk import best_of_block, exact_top_k, integer_vectors


def brute(rows, every, k):
    vs = [(i, [math.floor(1024 * x) for x in v]) for i, v in rows if i is not None and v is not None and all(x is not None and math.isfinite(x) for x in v)]
    out = []
    for q, a in vs:
        if q % every == 0:
            best = sorted((-sum(x * y for x, y in zip(a, b, strict=False)), i) for i, b in vs if i != q)[:k]
            out += [(q, r + 1, i, -s) for r, (s, i) in enumerate(best)]
    return sorted(out)


def test_against_brute_force(spark, sf, monkeypatch):
    import layoutpilot.llm.exact_topk as m

    monkeypatch.setattr(m, "CANDIDATES", 64)
    monkeypatch.setattr(m, "SHARD", 24)
    monkeypatch.setattr(m, "QUERIES", 8)
    monkeypatch.setattr(m, "TOGETHER", 3)
    monkeypatch.setattr(m, "OPEN", 10)
    rows = [(r.vec_id, list(r.embedding)) for r in spark.read.parquet(f"{sf}/embeddings.parquet").collect()]
    rows += [(100000, None), (100100, [float("nan")] * 64), (100200, [None] * 64), (100300, [0.0] * 64), (100301, [0.0] * 64), (100400, [float("inf")] * 64), (100500, [0.5, -0.5])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    rows = [(r.vec_id, r.embedding) for r in df.collect()]
    got = sorted(tuple(r) for r in exact_top_k(integer_vectors(df), 20, 10).select("query_id", "rank", "vec_id", "score").collect())
    assert got == brute(rows, 20, 10)


def test_few_and_none(spark):
    df = spark.createDataFrame([(0, [1.0]), (1, [2.0]), (2, [2.0])], "vec_id long, embedding array<float>")
    assert [tuple(r) for r in exact_top_k(integer_vectors(df)).orderBy("rank").collect()] == [(0, 1, 1, 2048 * 1024), (0, 2, 2, 2048 * 1024)]
    assert exact_top_k(integer_vectors(df.where("vec_id < 0"))).count() == 0


def test_queries_stop_before_the_lists_end(spark, sf):
    rows = integer_vectors(spark.read.parquet(f"{sf}/embeddings.parquet")).collect()
    x, ids = np.array([r.v for r in rows], float), np.array([r.vec_id for r in rows])
    own = ids % 20 == 0
    query, vec, score, shares = best_of_block(x, ids, x[own], ids[own], 10)
    assert (shares < 1).mean() > 0.9 and len(query) == 10 * own.sum()
    for q in ids[own]:
        exact = sorted(zip(-(x @ x[ids == q][0]), ids, strict=True))
        assert [(-s, i) for s, i in exact if i != q][:10] == list(zip(score[query == q], vec[query == q], strict=True))


def test_heads_alone_settle_a_hopeless_shard():
    gen = np.random.default_rng(0)
    x = gen.integers(-5, 6, (9000, 8)).astype(float)
    x[:20] += 1000
    ids, q = np.arange(9000), np.full((1, 8), 10.0)
    *_, shares = best_of_block(x, ids, q, np.array([-1]), 10)
    assert (shares[1:] == 0).all()


def test_other_columns_may_have_any_name(spark):
    df = spark.createDataFrame([(i, [float(i), 1.0], 5, 6) for i in range(4)], "vec_id long, embedding array<float>, v long, rank int")
    assert exact_top_k(integer_vectors(df), 2).count() == 6
