import hashlib
import random

import numpy as np

from layoutpilot.llm.suffix_dedup import LENGTH, without_repeats
from layoutpilot.llm.suffix_sort import sort_suffixes


def brute(rows):
    first = {}
    for i, t in rows:
        b = (t or "").encode()
        if i is not None:
            for s in range(len(b) - LENGTH + 1):
                w = b[s : s + LENGTH]
                first[w] = min(i, first.get(w, i))
    out = []
    for i, t in rows:
        b = (t or "").encode()
        gone = bytearray(len(b))
        for s in range(len(b) - LENGTH + 1):
            if i is not None and first[b[s : s + LENGTH]] < i:
                gone[s : s + LENGTH] = b"\1" * LENGTH
        kept = bytes(x for x, g in zip(b, gone, strict=True) if not g)
        out.append((i, len(b), sum(gone), sum(g and not (k and gone[k - 1]) for k, g in enumerate(gone)), hashlib.sha256(kept).hexdigest()))
    return sorted(out, key=str)


def got(df):
    return sorted(((r.doc_id, r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in df.collect()), key=str)


def test_given_documents(docs_of, corpus):
    assert got(without_repeats(docs_of(corpus).repartition(3))) == brute(corpus)


def test_planted_and_edge_texts(docs_of):
    rnd = random.Random(3)
    text = lambda n: "".join(rnd.choice("abcdefgh ") for _ in range(n))
    passages, rows = [text(rnd.randint(45, 160)) for _ in range(12)], []
    for i in range(150):
        parts = [text(rnd.randint(0, 60))]
        for _ in range(rnd.randint(0, 4)):
            p = rnd.choice(passages)
            a = rnd.randint(0, 20)
            parts += [p[a : len(p) - rnd.randint(0, 20)], text(rnd.randint(0, 30))]
        rows.append((rnd.randint(0, 120), "".join(parts)))
    rows += [(500, None), (501, ""), (502, "x" * 49), (503, "x" * 50), (504, "x" * 5000), (505, "xy" * 3000), (506, "y" + "xy" * 100), (507, "é" * 60), (508, "aé" + "é" * 30)]
    rows += [(600, passages[0]), (600, passages[0]), (601, rows[5][1]), (601, rows[6][1]), (None, passages[0])]
    assert got(without_repeats(docs_of(rows).repartition(5))) == brute(rows)


def test_kept_bytes_and_empty(docs_of):
    p = "the same long passage that two documents share, word for word, again"
    out = {r.doc_id: bytes(r.kept) for r in without_repeats(docs_of([(1, p), (2, "A" + p + "B")])).collect()}
    assert out == {1: p.encode(), 2: b"AB"}
    assert without_repeats(docs_of([])).count() == 0


def test_sort_suffixes_is_a_sort():
    rnd = random.Random(8)
    raw = bytes(rnd.choice(b"ab") for _ in range(300)) + b"a" * 200 + (b"abcabcabc" * 30)
    data, starts = np.frombuffer(raw, np.uint8), np.arange(len(raw) - 50 + 1)
    rnd2 = np.random.default_rng(1)
    rnd2.shuffle(starts)
    order, rank = sort_suffixes(data, starts, 50)
    strings = [raw[s : s + 50] for s in starts]
    assert [strings[i] for i in order] == sorted(strings)
    for a in range(0, len(starts), 7):
        for b in range(len(starts)):
            assert (rank[a] == rank[b]) == (strings[a] == strings[b])
            assert (rank[a] < rank[b]) == (strings[a] < strings[b])


def test_groups_of_several_lengths_are_sorted_apart():
    gen = np.random.default_rng(5)
    data = gen.integers(97, 99, 4000).astype(np.uint8)
    data[1000:1400] = data[:400]
    starts, within = gen.integers(0, 3900, 900), gen.integers(0, 7, 900)
    size = 50 + within * 4
    order, rank = sort_suffixes(data, starts, size, within=within)
    raw = data.tobytes()
    keyed = [(w, raw[s : s + n]) for w, s, n in zip(within.tolist(), starts.tolist(), size.tolist(), strict=True)]
    assert [keyed[i] for i in order] == sorted(keyed)
    seen = {}
    for k, r in zip(keyed, rank.tolist(), strict=True):
        assert seen.setdefault(r, k) == k
    assert len(seen) == len(set(keyed))


def test_every_equality_is_decided_by_the_sort(docs_of, monkeypatch):
    import layoutpilot.llm.suffix_dedup as m

    # all surroundings meet as if they were alike: only the sort tells them apart
    monkeypatch.setattr(m, "_alike", lambda h, before, size: np.unique(size, return_inverse=True)[1])
    rnd = random.Random(6)
    parts = ["".join(rnd.choice("abcd ") for _ in range(90)) for _ in range(8)]
    rows = [(i, "".join(rnd.choice(parts)[rnd.randint(0, 9) :] for _ in range(3))) for i in range(60)]
    ids, texts = np.array([r[0] for r in rows]), [r[1].encode() for r in rows]
    body = np.frombuffer(b"".join(t[:70] for t in texts), np.uint8)
    n = len(rows)
    entry, first, stop = m.removed_runs(ids, np.zeros(n, np.int64), np.zeros(n, np.int64), np.full(n, 20), body)
    got = {(int(e), s) for e, a, b in zip(entry, first, stop, strict=True) for s in range(a, b)}
    heads = {i: t[: m.GRAM] for i, t in enumerate(texts)}
    want = {(i, s) for i in range(n) for s in range(21) for j in range(i) if heads[i] == heads[j] for u in range(21) if texts[i][s : s + 50] == texts[j][u : u + 50]}
    assert got == want


def test_other_columns_may_have_any_name(spark):
    p = "the same long passage that two documents share, word for word, again"
    df = spark.createDataFrame([(1, p, 3, 4, 5), (2, p, 3, 4, 5)], "doc_id long, text string, k long, part int, id long")
    assert {r.doc_id: r.n_removed for r in without_repeats(df).collect()} == {1: 0, 2: len(p)}
