import hashlib
import random
import re
from collections import Counter

from layoutpilot.llm import secrets as S


def base(text):
    out = []
    for m in re.finditer(r"""(?ai:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", text):
        if len(m[1]) >= 6:
            out.append((m.start(), 0, m.end()))
    out += [(m.start(), 1, m.end()) for m in re.finditer("AKIA[A-Z0-9]+", text) if m.end() - m.start() >= 20]
    out += [(m.start(), 2, m.end()) for m in re.finditer("[0-9a-f]+", text) if m.end() - m.start() >= 24]
    return sorted(out)


def test_base_spans_on_given_and_edge_texts(docs_of, corpus):
    rows = [*corpus, (9001, None), (9002, ""), (9003, "é password = 'abc123' Passwd:x"), (9004, "ü token: aaaaaa AKIA" + "Q" * 16 + " " + "0a" * 12), (9005, "deadbeef" * 2000)]
    got = {r.doc_id: r for r in S.secret_report(docs_of(rows)).collect()}
    for i, t in rows:
        want = base(t or "")
        assert [got[i].n_assign, got[i].n_access, got[i].n_hex] == [sum(k == x for _, k, _ in want) for x in range(3)]
        said = ",".join(f"{S.KINDS[k]}:{a}:{b}" for a, k, b in want)
        assert got[i].base_sha256 == hashlib.sha256(said.encode()).hexdigest()
        assert set(filter(None, said.split(","))) <= set(got[i].spans.split(","))


def test_random_runs_are_found_and_words_are_not(docs_of):
    rnd = random.Random(1)
    words = "the of and report thing morning evening market people little with there would".split()
    rows, planted = [], {}
    for i in range(120):
        text = " ".join(rnd.choice(words) for _ in range(60))
        if i % 2:
            key = "".join(rnd.choice("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789") for _ in range(36)) + "7"
            planted[i] = len(text) + 1
            text += " " + key + " " + rnd.choice(words)
        else:
            text += " report-of-the-2024-evening-market " + rnd.choice(words)
        rows.append((i, text))
    got = {r.doc_id: r.spans for r in S.secret_report(docs_of(rows)).collect()}
    hit = sum(f"random:{planted[i]}:" in got[i] for i in planted)
    false = sum("random" in got[i] for i in got if i not in planted)
    assert hit >= 57 and false <= 0.1 * hit


def test_battery_speaks_on_the_given_texts(spark):
    """Every long key of the given texts is found by the tests alone; long words are not. The smallest tables hold none."""
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    text = {r.doc_id: r.text for r in docs.collect()}
    runs = sum(len(re.findall("[A-Za-z0-9+/_-]{16,}", t or "")) for t in text.values())
    spans = [(r.doc_id, *s.split(":")) for r in S.secret_report(docs).collect() for s in r.spans.split(",") if s]
    told = [text[i][int(a) : int(b)] for i, k, a, b in spans if k == "random"]
    keys = [w for t in text.values() for w in re.findall("[A-Za-z0-9+/_-]{30,}", t or "")]
    assert runs > len(told) > 0 and len(told) >= 0.8 * len(keys)
    assert sum(w.isalpha() for w in told) <= 0.1 * len(told)


def test_cut_of_the_control():
    own, twins = Counter({0: 20, -1: 10, -40: 70}), Counter({-30: 1, -40: 99})
    assert S.lowest_cut(own, twins, 0.05) == -1
    assert S.lowest_cut(Counter({-40: 100}), twins, 0.05) is None
    assert S.lowest_cut(Counter(), Counter(), 0.05) is None


def test_a_discovery_over_a_base_span_is_told_beside_it(docs_of):
    rnd = random.Random(4)
    key = lambda: "".join(rnd.choice("0123456789abcdef") for _ in range(64))
    rows = [(i, "the evening of the long report " * 9 + (f"token={key()}" if i % 2 else "")) for i in range(100)]
    spans = [r.spans for r in S.secret_report(docs_of(rows)).orderBy("doc_id").collect()]
    assert sum("assign" in s and "random" in s and "hex" in s for s in spans[1::2]) >= 45 and not any(spans[::2])


def test_very_long_text_and_clashing_names(spark):
    long = "word " * 400_000 + "AKIA" + "Q" * 16
    df = spark.createDataFrame([(1, long, 5, "x"), (2, None, 5, "x")], "doc_id long, text string, found int, spans string")
    assert {r.doc_id: r.n_access for r in S.secret_report(df).collect()} == {1: 1, 2: 0}
    assert S.hide_secrets(df).columns == df.columns


def test_hiding_keeps_the_rest(docs_of):
    df = docs_of([(1, "é token=abcdef99 end"), (2, "plain"), (3, None)])
    got = {r.doc_id: r.text for r in S.hide_secrets(df).collect()}
    assert got == {1: "é [secret] end", 2: "plain", 3: None}
    assert S.hide_secrets(docs_of([])).columns == df.columns


def test_empty(docs_of):
    assert S.secret_report(docs_of([])).count() == 0
