import hashlib
import re
from collections import Counter

import duckdb
import pytest

import corpus_pipeline as P
from layoutpilot.llm import quality, secrets
from tests_llm_helpers import brute_components, water_fill


@pytest.fixture(scope="module")
def stages(spark, sf, tmp_path_factory):
    """Each stage's output, written and read again."""
    docs, out = spark.read.parquet(f"{sf}/documents.parquet"), []
    for k, (_, f) in enumerate(P.STAGES):
        path = str(tmp_path_factory.mktemp("stage") / str(k))
        f(spark, docs, sf).write.parquet(path)
        docs = spark.read.parquet(path)
        out.append(docs)
    return out


def rows(df):
    return [(r.doc_id, r.text, r.source) for r in df.select("doc_id", "text", "source").collect()]


def test_stage_names_and_columns(spark, sf, stages):
    assert len(P.STAGES) == 5
    names = spark.read.parquet(f"{sf}/documents.parquet").columns
    assert all(s.columns == names for s in stages[:-1])


def test_quality(sf, stages):
    con = duckdb.connect()
    con.execute(f"CREATE VIEW documents AS SELECT * FROM '{sf}/documents.parquet'")
    want = {r[0] for r in con.execute(f"SELECT doc_id FROM ({quality.ORACLE}) WHERE kept").fetchall()}
    assert {r.doc_id for r in stages[0].collect()} == want


def test_one_of_each_group(stages):
    want = {c for _, _, c in brute_components([(i, t) for i, t, _ in rows(stages[0])])}
    assert sorted(r.doc_id for r in stages[1].collect()) == sorted(want)


def test_secrets_are_masked(stages):
    before = {i: t for i, t, _ in rows(stages[1])}
    spans = {r.doc_id: r.spans for r in secrets.secret_report(stages[1]).collect()}
    after = {i: t for i, t, _ in rows(stages[2])}
    assert after.keys() == before.keys()
    for i, t in before.items():
        out, end = [], 0
        for a, b in sorted((int(x.split(":")[1]), int(x.split(":")[2])) for x in filter(None, spans[i].split(","))):
            if a >= end:
                out += [t[end:a], "[secret]"]
            end = max(end, b)
        assert after[i] == "".join([*out, t[end:]])
    assert all(r.n_chars == len(r.text) for r in stages[2].collect())


def test_mixing(stages):
    docs = rows(stages[2])
    n = {i: len(re.findall(r"[^\x20\x09-\x0D]+", t or "")) for i, t, _ in docs}
    sizes = Counter()
    for i, _, s in docs:
        sizes[s] += n[i]
    names = sorted(sizes, key=lambda s: (s is None, s or ""))
    target = water_fill(sizes, {s: (5, 2, 1)[k % 3] for k, s in enumerate(names)}, 1.5 * sum(sizes.values()))
    want = Counter()
    for i, _, s in docs:
        rate = target[s] / sizes[s] if sizes[s] else 0.0
        coin = int(hashlib.md5(f"mix-1:{i}".encode()).hexdigest()[:8], 16) / 4294967296
        copies = int(rate) + (coin < rate - int(rate))
        if copies:
            want[i] = copies
    assert Counter(r.doc_id for r in stages[3].select("doc_id").collect()) == want


def test_packing_covers_every_copy(stages):
    from layoutpilot.llm.packing import encoder

    tokens = Counter()
    for i, t, _ in rows(stages[3]):
        tokens[i] += len(encoder()(t or "")) + 1
    got, fill = Counter(), Counter()
    for r in stages[4].collect():
        got[r.doc_id] += r.length
        fill[r.sequence_id] += r.length
    assert got == tokens and max(fill.values()) <= 1024


def test_run(spark, sf, stages):
    out = P.run(spark, sf)
    assert out.agg({"length": "sum"}).first()[0] == stages[4].agg({"length": "sum"}).first()[0]
