import re

import pytest

from layoutpilot.llm import mixing, quality, url_rules

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def brute_quality(t):
    w = WORD.findall(t or "")
    grams, cover = {}, set()
    for i in range(len(w) - 2):
        grams.setdefault(tuple(w[i : i + 3]), []).append(i)
    for at in grams.values():
        if len(at) > 1:
            cover |= {i + k for i in at for k in range(3)}
    lines = [x for x in (t or "").split("\n") if WORD.search(x)]
    return (len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in t or ""), len(lines) - len(set(lines)), len(cover))


def test_quality_features(docs_of, corpus):
    rows = [*corpus, (-1, None), (-2, ""), (-3, "a a a a"), (-4, "x y\n\nx y\r\nx y\n"), (-5, "# é | ü\v| z"), (-6, "b c " * 20000)]
    got = {r.doc_id: r for r in quality.quality_report(docs_of(rows)).collect()}
    for i, t in rows:
        r = got[i]
        want = brute_quality(t)
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) == want
        assert r.base_failed == (want[0] < 50 or 100 * want[4] > 50 * want[0])
        assert not (r.kept and r.base_failed)


def test_quality_keeps_rows_whole(docs_of, corpus):
    df = docs_of(corpus).withColumnRenamed("lang", "n_words").withColumnRenamed("source", "kept")
    out = quality.keep_good(df)
    assert out.columns == df.columns
    want = {r.doc_id for r in quality.quality_report(docs_of(corpus)).where("kept").collect()}
    assert {r.doc_id for r in out.collect()} == want and want
    assert quality.keep_good(docs_of([])).count() == 0


def water_fill(sizes, weights, total):
    target, open_ = dict.fromkeys(sizes, 0.0), set(sizes)
    while open_:
        rest = total - sum(target[s] for s in sizes if s not in open_)
        level = rest / sum(weights[s] for s in open_)
        full = {s for s in open_ if level * weights[s] > 2 * sizes[s]}
        for s in open_:
            target[s] = 2.0 * sizes[s] if s in full else level * weights[s]
        if not full:
            break
        open_ -= full
    return target


def test_mixing_targets_and_copies(docs_of, corpus):
    rows = [(i, t, ["b", "a", None, "zz", "c"][i % 5] if i % 7 else "b") for i, t in corpus]
    rows += [(-1, None, "a"), (-2, "", "empty"), (-3, "one two", "tiny")]
    df = docs_of(rows)
    got = mixing.with_copies(df).collect()
    sizes, names = {}, sorted({r[2] for r in rows}, key=lambda s: (s is None, s or ""))
    for _, t, s in rows:
        sizes[s] = sizes.get(s, 0) + len(WORD.findall(t or ""))
    target = water_fill(sizes, {s: (5, 2, 1)[k % 3] for k, s in enumerate(names)}, 1.5 * sum(sizes.values()))
    for r in got:
        assert r.source_size == sizes[r.source] and r.target == pytest.approx(target[r.source], rel=1e-9)
        assert 0 <= r["__copies"] <= 2
    again = mixing.mixed(df)
    assert again.columns == df.columns and again.count() == sum(r["__copies"] for r in got)
    assert mixing.mixed(docs_of([])).count() == 0


def brute_rule(url):
    u = url or ""
    host, path = "", ""
    if "://" in u:
        rest = u.split("://", 1)[1]
        m = re.match(r"([^/?#]*)([^?#]*)", rest, re.S)
        host, path = re.sub("[A-Z]", lambda x: x[0].lower(), m[1]), m[2]
    fits = [(len(h + p), len(h), h + p, v) for h, p, v in url_rules.RULES if (host == h or host.endswith("." + h)) and path.startswith(p)]
    return (host, path, max(fits)[2], max(fits)[3]) if fits else (host, path, None, "allow")


def test_url_rules(spark, sf):
    pages = [(r.page_id, r.url) for r in spark.read.parquet(f"{sf}/pages.parquet").collect()]
    odd = ["http://NET/x", "http://net", "https://example.net/en/a?b#c", "ftp://a.b.example.net/en", "x://example.com/de/", "http://notexample.com/de/", "http://org/fr/#", "http://a.org/fr/x", "", None, "no scheme/net/", "a://b://c.net/", "http://é.net/ü", "http://a..net/", "http://x.net?q=/"]
    rows = [*pages, *((-k, u) for k, u in enumerate(odd)), (pages[0][0], pages[0][1])]
    df = spark.createDataFrame([(i, u, "clash") for i, u in rows], "page_id long, url string, rule string")
    rules = spark.createDataFrame(list(url_rules.RULES), "host string, path string, verdict string")
    got = sorted(((r.page_id, r.host, r.path, r.rule, r.verdict) for r in url_rules.url_verdicts(df, rules).collect()), key=str)
    assert got == sorted(((i, *brute_rule(u)) for i, u in rows), key=str)
    assert url_rules.url_verdicts(df.limit(0), rules).count() == 0


def test_deeply_nested_rules(spark):
    rules = [("net", "/", "block"), ("b.net", "/", "allow"), ("a.b.net", "/x/", "block"), ("a.b.net", "/x/y/", "allow"), ("c.net", "/", "allow"), ("net", "/x/y/z", "allow")]
    urls = ["http://a.b.net/x/y/z", "http://a.b.net/x/1", "http://a.b.net/q", "http://d.b.net/x/y/z", "http://z.net/x/y/zz", "http://cc.net/", "http://c.net/x/y/z/long", "http://bb.net/x"]
    df = spark.createDataFrame(list(enumerate(urls)), "page_id long, url string")
    got = {r.page_id: r.rule for r in url_rules.url_verdicts(df, spark.createDataFrame(rules, "host string, path string, verdict string")).collect()}
    for i, u in enumerate(urls):
        host, path = re.match(r"http://([^/]*)(.*)", u).groups()
        fits = [(len(h + p), len(h), h + p) for h, p, _ in rules if (host == h or host.endswith("." + h)) and path.startswith(p)]
        assert got[i] == max(fits)[2]


def test_names_that_clash_and_very_long_texts(spark):
    df = spark.createDataFrame([(1, "word " * 300_000, "a", 9.0, "x"), (2, None, None, 9.0, "x"), (3, "b c", "a", 9.0, "x")], "doc_id long, text string, source string, rate double, target string")
    out = {r.doc_id: r for r in mixing.with_copies(df).collect()}
    assert out[1]["__size"] == 300_000 and out[2]["__size"] == 0 and out[1].source_size == 300_002
    assert mixing.mixed(df).columns == df.columns
