import zlib

import numpy as np

from layoutpilot.llm import toxicity as T


def test_held_out_accuracy(spark):
    sf = "/root/testdata/sf0.1"
    out = T.op9(spark, sf)
    lab = spark.read.parquet(f"{sf}/labels.parquet")
    rows = out.join(lab, "doc_id").where("held_out").select("predicted", "toxic", "score", "doc_id").collect()
    assert all(zlib.crc32(str(r.doc_id).encode()) % 4 == 2 for r in rows)
    p, y = np.array([r.predicted for r in rows]), np.array([r.toxic for r in rows])
    assert ((p == y).mean() > 0.97) and (p[y == 1].mean() > 0.85) and (p[y == 0].mean() < 0.02)


def test_edges(docs_of):
    m = T.fit(["you fool. good day"] * 20 + ["good day. nice tree"] * 60, [1] * 20 + [0] * 60)
    rows = [(1, None), (2, ""), (3, "nice tree. you fool!"), (4, "good day"), (3, "nice tree. you fool!"), (None, "fool")]
    got = T.toxicity_scores(docs_of(rows), m).collect()
    assert len(got) == 6
    by = {r.doc_id: r for r in got}
    assert by[1].score == by[2].score == 0 and by[3].score > 0.5 > by[4].score
    assert by[3].worst_start == 11
    assert T.toxicity_scores(docs_of([]), m).count() == 0
    assert T.fit(["a"], [1]).bias < -30


def noisy_or(text, words, weights, bias):
    """The score, sentence by sentence and word by word; ``words`` maps spelled features to places."""
    import math
    import re

    clear = 1.0
    for sentence in re.split(r"[.!?\n]", text or ""):
        low = re.findall(r"(?:[a-z]|[^\x00-\x7f])+", re.sub("[A-Z]", lambda m: m[0].lower(), sentence))
        if low:
            raw = [w.encode() for w in low]
            feats = {("whole", w) for w in raw} | {(k, w[:k]) for w in raw for k in T.HEADS if len(w) > k}
            z = bias + sum(weights[words[f]] for f in feats if f in words)
            clear *= 1 - min(1 / (1 + math.exp(-z)), 1 - 1e-12)
    return 1 - clear


def test_scores_are_those_of_a_plain_noisy_or(docs_of, corpus):
    gen = np.random.default_rng(2)
    spelled = {}
    for _, t in corpus[:40]:
        for w in (t or "").split()[:9]:
            raw = "".join(c for c in w.lower() if c.isalpha()).encode()
            if len(raw) > 5 and raw.isascii():
                spelled.setdefault(("whole", raw), 0)
                spelled.setdefault((4, raw[:4]), 0)
    hashed = {}
    for kind, raw in spelled:
        data = np.frombuffer(raw, np.uint8)
        h = T.span_hashes(T.prefix_sums(T.FOLDED, data), np.array([0]), np.array([len(raw)]))[0] ^ np.uint64(0 if kind == "whole" else kind)
        hashed[int(h)] = (kind, raw)
    order = sorted(hashed)
    words = {hashed[h]: i for i, h in enumerate(order)}
    model = T.Model(np.array(order, np.uint64), gen.normal(size=len(order)) * 2, -3.0)
    rows = [*corpus[:60], (9001, None), (9002, ""), (9003, "a. " * 50_000)]
    got = {r.doc_id: r.score for r in T.toxicity_scores(docs_of(rows), model).collect()}
    for i, t in rows:
        assert abs(got[i] - noisy_or(t, words, model.weights, model.bias)) < 1e-9


def test_fitting_sample_is_bounded(spark, monkeypatch):
    seen = []
    monkeypatch.setattr(T, "fit", lambda texts, labels: seen.append((texts, labels)))
    docs = spark.createDataFrame([(1, "b", 0), (1, "a", 0), (2, "x" * 40_000, 0), (3, None, 0), (4, "d", 0)], "doc_id long, text string, toxic int")
    labels = spark.createDataFrame([(1, 1), (2, 1), (3, 0), (4, 0), (5, 0)], "doc_id long, toxic int")
    T.learn(docs, labels)
    assert seen == [(["a", "d"], [1, 0])]
