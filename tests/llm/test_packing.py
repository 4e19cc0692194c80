import zlib

import numpy as np

from layoutpilot.llm.packing import best_two_fit, encoder, packed_pieces


def test_pieces_cover_documents_and_sequences(docs_of, corpus):
    from layoutpilot import _tokenizer_assets
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    rows = [*corpus[:80], (90001, None), (90002, ""), (90003, "long word " * 3000), (90003, "twice"), (90004, "a <|endoftext|> b")]
    out = packed_pieces(docs_of(rows).repartition(2)).collect()
    want = {}
    for i, t in rows:
        want.setdefault(i, []).append([*tok.encode(t or "", add_special_tokens=False).ids, 2])
    for i, lists in want.items():
        own = [r for r in out if r.doc_id == i]
        assert sum(r.length for r in own) == sum(map(len, lists))
        if len(lists) == 1:
            ids = np.array(lists[0], "<u4")
            for k, r in enumerate(sorted(own, key=lambda r: r.piece)):
                assert r.piece == k and r.ids_crc32 == zlib.crc32(ids[r.start : r.start + r.length].tobytes())
                assert r.length == 1024 or k == 0
    seqs = {}
    for r in out:
        seqs.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for parts in seqs.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= 1024
    total = sum(r.length for r in out)
    assert len(seqs) <= -(-total // 1024) * 1.1 + 2


def test_exchange_of_the_smallest_piece():
    # greedy: 6+3 leaves 1; 3 goes out for 2+2, which fills the bin
    counts = [0] * 11
    counts[6], counts[3], counts[2] = 5, 5, 10
    assert best_two_fit(counts, 10) == [([6, 2, 2], 5), ([3, 3, 3], 1), ([3, 3], 1)]


def test_fillings_hold_every_piece_and_are_dense():
    gen = np.random.default_rng(0)
    counts = np.bincount(np.minimum(gen.geometric(0.004, 30_000), 1024), minlength=1025).tolist()
    fillings = best_two_fit(counts, 1024)
    got = [0] * 1025
    for held, n in fillings:
        assert sum(held) <= 1024
        for k in held:
            got[k] += n
    assert got == counts
    total = sum(k * c for k, c in enumerate(counts))
    assert sum(n for _, n in fillings) <= -(-total // 1024) * 1.005 + 1


def test_ids_are_those_of_tokenizers(corpus):
    from layoutpilot import _tokenizer_assets
    from tokenizers import Tokenizer

    tok, enc = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json")), encoder()
    for _, t in corpus[:60]:
        assert list(enc(t)) == tok.encode(t, add_special_tokens=False).ids


def test_empty_table(docs_of):
    assert packed_pieces(docs_of([])).count() == 0


def test_very_long_runs_go_through(docs_of):
    from layoutpilot import _tokenizer_assets
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    texts = [" " * 5_000_000, "\n" * 5_000_000, "ab" * 200_000 + " c"]
    out = packed_pieces(docs_of(list(enumerate(texts)))).collect()
    for i, t in enumerate(texts):
        ids = np.array([*tok.encode(t, add_special_tokens=False).ids, 2], "<u4")
        own = sorted((r for r in out if r.doc_id == i), key=lambda r: r.start)
        assert sum(r.length for r in own) == len(ids)
        assert all(r.ids_crc32 == zlib.crc32(ids[r.start : r.start + r.length].tobytes()) for r in own)


def two_fit_document_by_document(lengths, capacity):
    """The same rule without counts: each piece is moved by itself. Returns the sorted contents of the bins."""
    waiting, bins = sorted(lengths, reverse=True), []
    while waiting:
        held, gap = [], capacity
        while fits := [x for x in waiting if x <= gap]:
            held.append(fits[0])
            waiting.remove(fits[0])
            gap -= fits[0]
        while gap and waiting:
            small = min(held)
            pairs = [(a + b, -a, a, b) for i, a in enumerate(waiting) for b in waiting[i + 1 :] if small < a + b <= gap + small]
            if not pairs:
                break
            best = max(p[0] for p in pairs)
            total, _, a, b = max(p for p in pairs if p[0] == best)
            for x in (a, b):
                waiting.remove(x)
            held.remove(small)
            held += [a, b]
            waiting = sorted([*waiting, small], reverse=True)
            gap += small - total
        bins.append(sorted(held, reverse=True))
    return bins


def test_counts_pack_as_documents_do():
    gen = np.random.default_rng(3)
    for _ in range(30):
        lengths = gen.integers(1, 41, 60).tolist()
        got = best_two_fit(np.bincount(lengths, minlength=41).tolist(), 40)
        alone = two_fit_document_by_document(lengths, 40)
        assert abs(sum(n for _, n in got) - len(alone)) <= 1
        assert sorted(x for b in alone for x in b) == sorted(lengths)


def test_other_columns_may_have_any_name(spark):
    df = spark.createDataFrame([(1, "a b", 7, 8, 9), (None, "c", 7, 8, 9)], "doc_id long, text string, part int, length long, number long")
    assert sorted((r.doc_id or 0, r.length) for r in packed_pieces(df).collect()) == [(0, 2), (1, 3)]
