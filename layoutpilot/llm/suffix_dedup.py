"""Removal of repeated 50-byte strings by suffix sorting, across documents of any number.

A byte goes if a 50-byte string over it also starts in a document with a smaller id. Sorting every suffix of a
corpus in one place does not scale, so suffixes are first dealt out by what they are made of:

* Each string of 50 bytes has an anchor, the 24-byte gram with the least hash in it. Equal strings have equal anchors at the same
  place, and neighbouring strings share theirs, so there is about one anchor for thirteen strings.
* Whole copies are settled by the hash of the text: all but those with the smallest id go, and one text stands for them.
* Pass 1 finds the anchors that occur in two different texts or more. Texts are read where they lie; hashes alone are shuffled.
* Pass 2 sends the surroundings of these anchors (some 63 bytes each) to the anchor's fragment. Deep-shallow sorting
  (``sort_suffixes``) finds which surroundings are equal: there the smallest id decides. Where the surroundings of an anchor differ,
  the suffixes at all their strings are sorted and each class of equal strings gets its smallest id.
* Pass 3 joins the removed runs with the texts.

Hashes deal out work and let one text stand for its whole copies; which of two texts' strings are equal is always decided by the sort.

Hot passages: a task sorts the surroundings among its own documents first and sends one of each class, so that a fragment
gets one row for each task and distinct surrounding, not one for each copy. The number of fragments follows from the bytes
of the texts, so that a fragment fits a task at any size of the input.

Defined results: null text is empty; rows without id take no part (nothing removed); repeated rows do not
remove each other; rows that share an id but not the text are judged apart; very long texts are read whole; empty tables give
empty results; of the input only id and text are read, so other columns may have any name.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from layoutpilot.llm.common import discard, n_partitions, table, text_bytes, written
from layoutpilot.llm.suffix_sort import sort_suffixes
from layoutpilot.llm.textbytes import EXACT, mix, power, prefix_sums, span_hashes, text_blocks

LENGTH, GRAM = 50, 24
GRAMS = LENGTH - GRAM + 1
#: The longest segment of entries that is sent as one.
LONGEST = 60_000
#: Bytes of text worked on at once: about seven arrays of 8 bytes a byte are alive.
BLOCK = 1_500_000
#: Bytes of text for each fragment; its anchors and surroundings are about as large.
FRAGMENT = 32 << 20
_U = np.uint64


def anchors(data: np.ndarray, bounds: np.ndarray):
    """Runs of strings with one anchor: (text, first start, last start, anchor place, anchor hash), and the prefix sums."""
    n = len(data)
    total = prefix_sums(EXACT, data)
    if n < LENGTH:
        return (*[np.empty(0, np.int64)] * 4, np.empty(0, _U), total)
    # hashes of all grams, in place: the inverse power brings each to the same scale
    gram = total[GRAM:] - total[:-GRAM]
    gram *= power("down", n - GRAM + 1)
    gram = mix(gram)
    least = gram & _U(0xFFFFFFFF00000000)
    least |= np.arange(n - GRAM + 1, dtype=_U)  # ties go to the first place
    wide = 1
    while wide * 2 <= GRAMS:
        np.minimum(least[:-wide], least[wide:], out=least[:-wide])
        least = least[:-wide]
        wide *= 2
    if GRAMS > wide:
        least = np.minimum(least[: len(least) - (GRAMS - wide)], least[GRAMS - wide :])
    least &= _U(0xFFFFFFFF)
    # strings that lie whole in a text are one span of starts for each text
    first, count = bounds[:-1], np.maximum(np.diff(bounds) - LENGTH + 1, 0)
    inside = np.zeros(n + 1, np.int8)
    np.add.at(inside, first[count > 0], 1)
    np.add.at(inside, (first + count)[count > 0], -1)
    inside = np.cumsum(inside[: n - LENGTH + 1], dtype=np.int8).astype(bool)
    turn = np.zeros(n - LENGTH + 2, bool)
    turn[first[count > 0]] = True
    turn[1:-1] |= least[1:] != least[:-1]
    new = np.flatnonzero(turn[:-1] & inside)
    if not len(new):
        return (*[np.empty(0, np.int64)] * 4, np.empty(0, _U), total)
    text = np.searchsorted(bounds, new, side="right") - 1
    last = np.minimum(np.append(new[1:], n), (first + count)[text]) - 1
    place = least[new].astype(np.int64)
    return text, new, last, place, gram[place], total


def _bucket(h: np.ndarray, parts: int) -> np.ndarray:
    return ((mix(h) >> _U(32)) * _U(parts) >> _U(32)).astype(np.int32)


def _pack(parts: np.ndarray, owner: np.ndarray, owned: dict[str, np.ndarray], **cols: np.ndarray) -> list[dict]:
    """Rows of one part each, as columns of bytes: entries by owner, ``counts`` of them, and what the owners have in common once."""
    if not len(parts):
        return []
    order = np.lexsort((owner, parts))
    parts, owner = parts[order], owner[order]
    new = np.concatenate([[True], (parts[1:] != parts[:-1]) | (owner[1:] != owner[:-1])])
    turn = np.flatnonzero(new)
    far = np.arange(len(new)) - turn[np.cumsum(new) - 1]
    turn = np.flatnonzero(new | (far % LONGEST == 0))  # counts have 16 bits: longer segments are cut
    ends = np.append(turn, len(parts))
    counts = np.diff(ends).astype(np.uint16)
    change = np.flatnonzero(np.concatenate([[True], parts[turn][1:] != parts[turn][:-1]]))
    cols = {c: v[order] for c, v in cols.items()}
    common = {c: v[owner[turn]] for c, v in owned.items()}
    rows = []
    for x, y in zip(change.tolist(), [*change[1:].tolist(), len(turn)], strict=True):
        i, j = ends[x], ends[y]
        rows.append({"part": int(parts[i]), "counts": counts[x:y].tobytes(), **{c: v[x:y].tobytes() for c, v in common.items()}, **{c: v[i:j].tobytes() for c, v in cols.items()}, "_rows": order[i:j]})
    return rows


_ASK = "part int, settled boolean, keys binary, counts binary, hashes binary"
_FLAG = "part int, keys binary, counts binary, hashes binary"
_SEND = "part int, settled boolean, keys binary, ids binary, counts binary, firsts binary, before binary, spread binary, stops binary, body binary"
_RUN = "part int, keys binary, counts binary, firsts binary, stops binary"
_KINDS = {"int": pa.int32(), "long": pa.int64(), "binary": pa.binary(), "boolean": pa.bool_(), "string": pa.string()}
_WIDE = {"hashes": np.uint32, "firsts": np.int64, "stops": np.int64}


def _batch(schema: str, rows: list[dict]) -> pa.RecordBatch:
    fields = [x.split() for x in schema.split(", ")]
    return pa.RecordBatch.from_arrays([pa.array([r.get(c) for r in rows], _KINDS[k]) for c, k in fields], names=[c for c, _ in fields])


def _goal(keys: np.ndarray, groups: int) -> np.ndarray:
    return (mix(keys.view(_U)) % _U(groups)).astype(np.int32)


def _ask(fragments: int, groups: int):
    """Pass 1, where the texts lie: distinct anchors of each text; what two of this task's texts share is settled here.

    Anchors go as 32 bits of their hash: a false meeting only means that pass 2 looks closer."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keys = batch.column(1).to_numpy()
            for at, data, bounds in text_blocks(batch.column(0), BLOCK):
                text, _, _, _, h, _ = anchors(data, bounds)
                if not len(h):
                    continue
                own = keys[at : at + len(bounds) - 1]
                _, first = np.unique(own, return_index=True)
                fresh = np.zeros(len(own), bool)
                fresh[first] = True
                h, text = h[fresh[text]], text[fresh[text]]
                order = np.lexsort((text, h))
                h, text = h[order], text[order]
                once = np.concatenate([[True], (h[1:] != h[:-1]) | (text[1:] != text[:-1])])
                h, text = h[once], text[once]
                lead = np.concatenate([[True], h[1:] != h[:-1]])
                many = ~lead | np.append(~lead[1:], False)
                send = ~many | lead
                low = h.astype(np.uint32)
                rows = [{"settled": False, **r} for r in _pack(_bucket(h[send], fragments), text[send], {"keys": own}, hashes=low[send])]
                rows += [{"settled": True, **r} for r in _pack(_goal(own[text[many]], groups), text[many], {"keys": own}, hashes=low[many])]
                yield _batch(_ASK, rows)

    return run


def _col(t: pa.Table, name: str, kind) -> np.ndarray:
    return np.frombuffer(b"".join(x.as_py() for x in t.column(name)), kind)


def _settled(t: pa.Table, *names: str) -> tuple[list[dict], pa.Table]:
    """Rows that only pass through, and the rest."""
    import pyarrow.compute as pc

    return t.filter(t.column("settled")).select(list(names)).to_pylist(), t.filter(pc.invert(t.column("settled")))


def _answer(groups: int):
    """Pass 1, by fragment: the anchors that occur in two texts."""

    def run(t: pa.Table) -> pa.Table:
        rows, t = _settled(t, "part", "keys", "counts", "hashes")
        keys, h = _col(t, "keys", np.int64), _col(t, "hashes", np.uint32)
        if len(h):
            keys, whose = np.unique(keys, return_inverse=True)
            whose = np.repeat(whose, _col(t, "counts", np.uint16))
            order = np.lexsort((whose, h))
            h, whose = h[order], whose[order]
            new = np.flatnonzero(np.concatenate([[True], h[1:] != h[:-1]]))
            last = np.append(new[1:], len(h)) - 1
            many = np.repeat(whose[new] != whose[last], last - new + 1)
            rows += _pack(_goal(keys[whose[many]], groups), whose[many], {"keys": keys}, hashes=h[many])
        return pa.Table.from_batches([_batch(_FLAG, rows)])

    return run


def _by_text(*names: str):
    """The values of each text together: (k, one binary for each name)."""

    def run(t: pa.Table) -> pa.Table:
        keys = np.repeat(_col(t, "keys", np.int64), _col(t, "counts", np.uint16))
        order = np.argsort(keys, kind="stable")
        keys = keys[order]
        new = np.flatnonzero(np.concatenate([[True], keys[1:] != keys[:-1]])) if len(keys) else np.empty(0, np.int64)
        stops = [*new[1:].tolist(), len(keys)] if len(new) else []
        cols = {"k": pa.array(keys[new])}
        for name in names:
            v = _col(t, name, _WIDE[name])[order]
            cols[name] = pa.array([v[a:b].tobytes() for a, b in zip(new.tolist(), stops, strict=True)], pa.binary())
        return pa.table(cols)

    return run


def _alike(h: np.ndarray, before: np.ndarray, size: np.ndarray) -> np.ndarray:
    """A number for each group of surroundings with one anchor at one place in them, and of one size: those that may be equal."""
    return np.unique(h ^ mix((before * 128 + size).astype(_U)), return_inverse=True)[1]


def _surroundings(fragments: int, groups: int):
    """Pass 2, with the texts: the surroundings of shared anchors; equal ones of this task go once, for the smallest id."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, keys, flags = batch.column(0).to_numpy(), batch.column(2).to_numpy(), batch.column(3)
            for at, data, bounds in text_blocks(batch.column(1), BLOCK):
                text, lo, hi, place, h, total = anchors(data, bounds)
                on = np.zeros(len(h), bool)
                edge = np.searchsorted(text, np.arange(len(bounds)))
                low = h.astype(np.uint32)
                for j in np.flatnonzero(np.diff(edge)).tolist():
                    known = np.unique(np.frombuffer(flags[at + j].as_py(), np.uint32))
                    own = low[edge[j] : edge[j + 1]]
                    spot = np.minimum(np.searchsorted(known, own), len(known) - 1)
                    on[edge[j] : edge[j + 1]] = known[spot] == own
                if not on.any():
                    continue
                text, lo, hi, place, h = text[on], lo[on], hi[on], place[on], h[on]
                own_ids, own_keys = ids[at : at + len(bounds) - 1], keys[at : at + len(bounds) - 1]
                size = hi - lo + LENGTH
                _, same = sort_suffixes(data, lo, size, within=_alike(h, place - lo, size))
                order = np.lexsort((own_ids[text], same))
                text, lo, hi, place, h, same = (v[order] for v in (text, lo, hi, place, h, same))
                new = np.flatnonzero(np.concatenate([[True], same[1:] != same[:-1]]))
                gone = own_ids[text] > np.repeat(own_ids[text[new]], np.diff(np.append(new, len(h))))
                first = lo - bounds[text]
                rows = [{"settled": True, **r} for r in _pack(_goal(own_keys[text[gone]], groups), text[gone], {"keys": own_keys}, firsts=first[gone], stops=(first + hi - lo + 1)[gone])]
                stay = ~gone
                text, lo, hi, place, h, first = (v[stay] for v in (text, lo, hi, place, h, first))
                size = hi - lo + LENGTH
                for r in _pack(_bucket(h, fragments), text, {"keys": own_keys, "ids": own_ids}, firsts=first, before=(place - lo).astype(np.uint8), spread=(hi - lo).astype(np.uint8)):
                    x = r["_rows"]
                    n = size[x]
                    body = data[np.repeat(lo[x] - np.cumsum(n) + n, n) + np.arange(n.sum())]
                    rows.append({"settled": False, "body": body.tobytes(), **r})
                yield _batch(_SEND, rows)

    return run


def removed_runs(ids: np.ndarray, firsts: np.ndarray, before: np.ndarray, spread: np.ndarray, body: np.ndarray):
    """(entry, first start, stop) of the strings that also occur under a smaller id, for entries of whole anchors."""
    size = spread + LENGTH
    off = np.cumsum(size) - size
    h = np.empty(len(off), _U)
    a = 0
    while a < len(off):  # hashes take 16 bytes a byte: one block of bodies at a time
        b = max(a + 1, int(np.searchsorted(off, off[a] + BLOCK)))
        total, o = prefix_sums(EXACT, body[off[a] : off[b - 1] + size[b - 1]]), off[a:b] - off[a]
        h[a:b] = span_hashes(total, o + before[a:b], o + before[a:b] + GRAM)
        a = b
    _, same = sort_suffixes(body, off, size, within=_alike(h, before, size))
    order = np.lexsort((ids, same, h))
    h, same, i = h[order], same[order], ids[order]
    new_h = np.concatenate([[True], h[1:] != h[:-1]])
    new = new_h | np.concatenate([[True], same[1:] != same[:-1]])
    kind = np.cumsum(new) - 1  # the distinct surrounding of each entry
    lead = np.flatnonzero(new)
    group = np.cumsum(new_h) - 1
    several = np.bincount(group[lead]) > 1
    plain = ~several[group] & (i > i[lead][kind])
    entry, first, stop = [order[plain]], [firsts[order[plain]]], [firsts[order[plain]] + spread[order[plain]] + 1]
    mixed = np.flatnonzero(several[group[lead]])  # distinct surroundings whose suffixes are sorted
    if len(mixed):
        src = order[lead[mixed]]
        count = spread[src] + 1
        base = np.cumsum(count) - count
        starts = np.repeat(off[src] - base, count) + np.arange(count.sum())
        _, rank = sort_suffixes(body, starts, LENGTH, within=np.repeat(group[lead[mixed]], count))
        least = np.full(len(rank), np.iinfo(np.int64).max)
        np.minimum.at(least, rank, np.repeat(ids[src], count))
        where = np.full(len(lead), -1)
        where[mixed] = base
        e = np.flatnonzero(several[group])
        src, kinds = order[e], kind[e]
        count = spread[src] + 1
        base = np.cumsum(count) - count
        own = np.arange(count.sum()) - np.repeat(base, count)
        out = least[rank[np.repeat(where[kinds], count) + own]] < np.repeat(ids[src], count)
        head = out & ((own == 0) | ~np.concatenate([[False], out[:-1]]))
        tail = out & (np.concatenate([own[1:] == 0, [True]]) | ~np.concatenate([out[1:], [False]]))
        who = np.repeat(src, count)
        entry.append(who[head])
        first.append(firsts[who[head]] + own[head])
        stop.append(firsts[who[tail]] + own[tail] + 1)
    return np.concatenate(entry), np.concatenate(first), np.concatenate(stop)


def _match(groups: int):
    """Pass 2, by fragment: the runs of removed string starts."""

    def run(t: pa.Table) -> pa.Table:
        rows, t = _settled(t, "part", "keys", "counts", "firsts", "stops")
        if t.num_rows:
            counts = _col(t, "counts", np.uint16)
            keys, whose = np.unique(_col(t, "keys", np.int64), return_inverse=True)
            whose = np.repeat(whose, counts)
            whole = lambda name: _col(t, name, np.uint8).astype(np.int64)
            entry, first, stop = removed_runs(np.repeat(_col(t, "ids", np.int64), counts), _col(t, "firsts", np.int64), whole("before"), whole("spread"), _col(t, "body", np.uint8))
            rows += _pack(_goal(keys[whose[entry]], groups), whose[entry], {"keys": keys}, firsts=first, stops=stop)
        return pa.Table.from_batches([_batch(_RUN, rows)])

    return run


def merged(firsts: np.ndarray, stops: np.ndarray) -> list[tuple[int, int]]:
    """Byte spans of the union of strings that start in [first, stop)."""
    order = np.argsort(firsts, kind="stable")
    a, b = firsts[order], np.maximum.accumulate((stops + LENGTH - 1)[order])
    new = np.concatenate([[True], a[1:] > b[:-1]])
    return list(zip(a[new].tolist(), b[np.append(np.flatnonzero(new)[1:] - 1, len(b) - 1)].tolist(), strict=True))


def _cut(with_kept: bool):
    """Pass 3: (id, text, copy, firsts, stops) to the result; a copy of a text with a smaller id goes whole."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            cols: list[list] = [[], [], [], [], []]
            for text, copy, firsts, stops in zip(*(batch.column(c) for c in range(1, 5)), strict=True):
                raw = text.as_py().encode() if text.is_valid else b""
                if copy.as_py() and len(raw) >= LENGTH:
                    spans = [(0, len(raw))]
                elif firsts.is_valid:
                    spans = merged(np.frombuffer(firsts.as_py(), np.int64), np.frombuffer(stops.as_py(), np.int64))
                else:
                    spans = []
                kept, end = [], 0
                for a, b in spans:
                    kept.append(raw[end:a])
                    end = b
                left = b"".join([*kept, raw[end:]]) if spans else raw
                for c, v in zip(cols, (len(raw), len(raw) - len(left), len(spans), hashlib.sha256(left).hexdigest(), left if with_kept else None), strict=True):
                    c.append(v)
            kinds = (pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.binary())
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(c, k) for c, k in zip(cols, kinds, strict=True))], names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "kept"])

    return run


def without_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", with_kept: bool = True) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 and kept (the remaining bytes) of every row."""
    spark = docs.sparkSession
    fragments = groups = max(n_partitions(spark), int(text_bytes(docs, text_col) / FRAGMENT) + 1)
    part = F.col("part")
    docs = docs.select(docs[id_col].cast("long").alias("id"), docs[text_col].cast("string").alias("text"))
    docs = docs.withColumns({"k": F.xxhash64("text", F.lit(1)), "k2": F.xxhash64("text", F.lit(2))})
    long = docs.where(F.col("id").isNotNull() & (F.octet_length("text") >= LENGTH))
    asked = long.select("text", "k").mapInArrow(_ask(fragments, groups), _ASK)
    flags = written(asked.repartitionById(fragments, part).groupBy("part").applyInArrow(_answer(groups), _FLAG), "suffix-flags")
    classes = written(docs.where("id is not null").groupBy("k", "k2").agg(F.min("id").alias("least")), "suffix-classes").withColumnsRenamed({"k2": "c2"})
    shared = flags.repartitionById(groups, part).groupBy("part").applyInArrow(_by_text("hashes"), "k long, hashes binary").join(classes, "k")
    firsts = long.join(shared, "k").where((F.col("k2") == F.col("c2")) & (F.col("id") == F.col("least")))
    sent = firsts.select("id", "text", "k", "hashes").mapInArrow(_surroundings(fragments, groups), _SEND)
    runs = written(sent.repartitionById(fragments, part).groupBy("part").applyInArrow(_match(groups), _RUN), "suffix-runs")
    discard(flags)
    spans = runs.repartitionById(groups, part).groupBy("part").applyInArrow(_by_text("firsts", "stops"), "k long, firsts binary, stops binary")
    known = classes.join(spans, "k", "left").withColumnRenamed("k", "c")
    out = docs.join(known, (F.col("k") == F.col("c")) & (F.col("k2") == F.col("c2")), "left")
    # a row without id takes no part, even if its text is that of others
    mine = lambda c: F.when(F.col("id").isNotNull(), F.col(c))
    out = out.select("id", "text", F.coalesce(F.col("id") > F.col("least"), F.lit(False)).alias("copy"), mine("firsts").alias("firsts"), mine("stops").alias("stops"))
    return out.mapInArrow(_cut(with_kept), "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, kept binary")


def op5(spark, sf_dir):
    return without_repeats(table(spark, sf_dir, "documents"), with_kept=False).drop("kept")
