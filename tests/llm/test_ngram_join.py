import random
import re

from layoutpilot.llm.ngram_join import jaccard_components, one_of_each

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def shingles(text):
    low = re.sub("[A-Z]+", lambda m: m[0].lower(), text or "")
    w = WORD.findall(low)
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set()


def brute(rows):
    sets = [(i, shingles(t)) for i, t in rows]
    root = list(range(len(sets)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a in range(len(sets)):
        for b in range(a):
            x, y = sets[a][1], sets[b][1]
            if x and y and min(len(x), len(y)) * 100 >= 75 * max(len(x), len(y)):
                o = len(x & y)
                if 100 * o >= 75 * (len(x) + len(y) - o):
                    root[find(a)] = find(b)
    least = {}
    for k, (i, s) in enumerate(sets):
        least[find(k)] = min(i, least.get(find(k), i))
    return sorted((i, len(s), least[find(k)]) for k, (i, s) in enumerate(sets))


def got(df):
    return sorted((r.doc_id, r.n_shingles, r.component_id) for r in df.collect())


def test_matches_brute_force_on_the_given_documents(docs_of, corpus):
    assert got(jaccard_components(docs_of(corpus))) == brute(corpus)


def test_edits_chains_and_edges(docs_of):
    rnd = random.Random(4)
    rows, base = [], [f"w{i}" for i in range(60)]
    for k in range(60):  # a drifting chain, near copies and borderline pairs
        base = [x if rnd.random() > 0.012 else f"n{k}" for x in base]
        rows.append((1000 - k, " ".join(base)))
    rows += [(k + 2000, " ".join(base[:50] + [f"t{k}", f"u{k}"])) for k in range(30)]
    rows += [(1, None), (2, ""), (3, " \n\t"), (4, "A b"), (5, "a  B"), (6, "a b c d e"), (7, "A B C D E"), (8, "é É"), (9, "é É"), (10, "É é"), (10, "É é")]
    rows += [(11, "x " * 30000), (12, "x " * 10)]
    assert got(jaccard_components(docs_of(rows))) == brute(rows)
    kept = one_of_each(docs_of(rows))
    assert sorted(r.doc_id for r in kept.collect()) == sorted({c for _, _, c in brute(rows)})


def test_hot_groups_in_blocks(docs_of, monkeypatch):
    import layoutpilot.llm.ngram_join as m

    monkeypatch.setattr(m, "HOT", 5)
    monkeypatch.setattr(m, "BLOCK", 7)
    monkeypatch.setattr(m, "COLUMNS", 50)
    monkeypatch.setattr(m, "PIVOTS", 2)
    rnd = random.Random(9)
    base, line = [f"w{i}" for i in range(80)], " all rights reserved by the company and its partners"
    rows = []
    for k in range(120):  # near copies of which some link and some do not, of several lengths
        rate = rnd.choice((0.01, 0.03, 0.06))
        own = [x if rnd.random() > rate else rnd.choice(("p", "q", f"n{k}")) for x in base[: rnd.choice((80, 70, 55, 40))]]
        rows.append((k, " ".join(own)))
    rows += [(200 + k, " ".join(f"z{k}{j}" for j in range(3)) + line) for k in range(40)]
    assert got(jaccard_components(docs_of(rows))) == brute(rows)


def test_empty_table_and_clashing_columns(docs_of):
    assert got(jaccard_components(docs_of([]))) == []
    df = docs_of([(1, "a b c d e f"), (2, "a b c d e f")]).withColumnRenamed("lang", "key").withColumnRenamed("source", "n")
    assert got(jaccard_components(df)) == [(1, 2, 1), (2, 2, 1)]
    assert one_of_each(df).columns == df.columns


def test_a_group_that_its_pivots_connect_is_not_compared_again(docs_of, monkeypatch):
    import layoutpilot.llm.ngram_join as m

    monkeypatch.setattr(m, "HOT", 5)
    monkeypatch.setattr(m, "BLOCK", 20)
    labels = []
    keep = m.written
    monkeypatch.setattr(m, "written", lambda df, label: labels.append((label, keep(df, label))) or labels[-1][1])
    rnd = random.Random(2)
    base = [f"w{i}" for i in range(100)]
    rows = [(k, " ".join(x if rnd.random() > 0.004 else f"n{k}" for x in base)) for k in range(200)]
    assert got(jaccard_components(docs_of(rows))) == brute(rows)
    tasks = dict(labels)["ngram-tasks"].count()
    assert tasks < 15  # ten blocks of the one component would be 55 pairs
