"""Secret scans: three fixed kinds, and random-looking runs found by a battery of randomness tests.

A candidate is every run of 16 or more characters of the base64 alphabets, those in a base span too. Its encoding is
inferred (the smallest alphabet that holds it) and three tests ask whether it is uniform noise in that alphabet: chi-squared over its
symbols, runs above and below the middle, and serial correlation at lag one. Fisher's sum makes one p-value: small for natural
writing, anything up to one for a key.

False discoveries are controlled with up to four twins for every candidate: as many letters of the text around it, put through the
same inference and tests. In each stratum of length the twins of all documents show how noise-like natural writing gets at
that length; a cut on the p-value is held to (1 + twins above) / (1 + twins) * candidates / candidates above <= level, and the lowest
such cut counts (Benjamini and Hochberg's rule with the twins as the null). Strata that cannot tell anything by
themselves, as they hold too few runs or keys, are pooled and asked again. All of it is computed from counts in bins over
all documents, some hundred numbers however large the corpus.

Defined results: null and empty texts have no spans; repeated rows come back each; an empty table gives an empty one;
positions are code points, ends exclusive; very long texts are read whole; of the input only id and text are read (``hide_secrets``
returns the other columns as they are), so they may have any name. A discovery over a base span is reported beside it.
Where too few candidates exist for the control, only the base kinds are found.
"""

from __future__ import annotations

import hashlib
import math
import re
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from layoutpilot.llm.common import table, written
from layoutpilot.llm.textbytes import runs_of, text_blocks

#: The base patterns.
ASSIGN = re.compile(rb"""(?i:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")
ACCESS = re.compile(rb"AKIA[A-Z0-9]+")
CUES = (b"password", b"passwd", b"secret", b"token", b"apikey", b"api_key")
KINDS = ("assign", "access", "hex", "random")
#: Alphabets from small to large.
ENCODINGS = tuple(
    x.encode()
    for x in (
        "0123456789abcdef",
        "0123456789ABCDEF",
        "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567",
        "0123456789abcdefghijklmnopqrstuvwxyz",
        "0123456789ABCDEFGHIJKLMNOPQRSTUVWXYZ",
        "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789",
        "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/",
        "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789-_",
    )
)
_LETTERS = b"abcdefghijklmnopqrstuvwxyz"
_RUN = np.zeros(256, bool)
_RUN[list(b"".join(ENCODINGS))] = True
_HEX = np.zeros(256, bool)
_HEX[list(ENCODINGS[0])] = True
#: What a twin is made of where a document has too few letters of its own.
_FILLER = b"thequickreportofthecommitteewasreadtothemembersonthelastdayandthentheyleftfortheeveningwithoutaword"
SHORTEST, HEX_LEAST = 16, 24
#: Length strata (upper ends) of the discovery control and its level; width and floor of its bins of log10 p.
STRATA, LEVEL, BIN, FLOOR = (23, 39), 0.05, 0.05, -30.0
TWINS = 4
_SPAN = "array<struct<start:int,kind:int,stop:int,stratum:int,own:int,twins:array<int>>>"


def _normal_tail(z: float) -> float:
    return math.erfc(abs(z) / math.sqrt(2))


def _chi2_tail(x: float, k: int) -> float:
    """Upper tail by the cube-root approximation."""
    z = ((x / k) ** (1 / 3) - (1 - 2 / (9 * k))) / math.sqrt(2 / (9 * k))
    return 0.5 * math.erfc(z / math.sqrt(2))


def noise_p(run: bytes, alphabet: bytes) -> float:
    """p-value of "uniform noise over the alphabet": three tests, joined by Fisher's method."""
    place = np.full(256, -1)
    place[list(alphabet)] = np.arange(len(alphabet))
    x = place[np.frombuffer(run, np.uint8)]
    x = x[x >= 0]
    n, a = len(x), len(alphabet)
    if n < 4:
        return 1.0
    p = [_chi2_tail(float(((np.bincount(x, minlength=a) - n / a) ** 2).sum() * a / n), a - 1)]
    above = x * 2 >= a
    n1 = int(above.sum())
    n2 = n - n1
    if n1 and n2:
        runs, mean = 1 + int((above[1:] != above[:-1]).sum()), 1 + 2 * n1 * n2 / n
        var = (mean - 1) * (mean - 2) / (n - 1)
        p.append(_normal_tail((runs - mean) / math.sqrt(var)) if var > 0 else 1.0)
    else:
        p.append(2.0 ** (1 - n))
    c = x - x.mean()
    v = float((c * c).sum())
    p.append(_normal_tail((float((c[1:] * c[:-1]).sum()) / v + 1 / n) * math.sqrt(n)) if v else 2.0 ** (1 - n))
    half = -sum(math.log(max(y, 1e-300)) for y in p)
    return math.exp(-half) * (1 + half + half * half / 2)


def encoding_of(run: bytes) -> bytes:
    symbols = set(run.rstrip(b"="))
    return next((e for e in ENCODINGS if symbols <= set(e)), ENCODINGS[-2])


def _bin(run: bytes) -> int:
    """The bin of log10 p of a run in its inferred encoding; 0 is the most noise-like."""
    return round(max(FLOOR, math.log10(max(noise_p(run, encoding_of(run)), 1e-300))) / BIN)


def own_and_twins(doc: bytes, start: int, stop: int) -> tuple[int, list[int]]:
    """Bins of a candidate and of stretches of as many letters from before and after it."""
    n = stop - start
    reach = 2 * TWINS * n
    before, after = (re.sub(rb"[^a-z]", b"", x.lower()) for x in (doc[max(0, start - reach) : start], doc[stop : stop + reach]))
    near = [before[i : i + n] for i in range(len(before) - n, -1, -n)][:TWINS]
    near += [after[i : i + n] for i in range(0, len(after) - n + 1, n)][: TWINS - len(near)]
    if not near:
        near = [((before + after) + _FILLER * (1 + n // len(_FILLER)))[:n]]
    return _bin(doc[start:stop]), [_bin(x) for x in near]


def base_spans(doc: bytes, hex_runs: list[tuple[int, int]]) -> list[tuple[int, int, int]]:
    """(start, kind, stop) in bytes, by start and then kind."""
    out = []
    low = doc.lower()
    if any(c in low for c in CUES):
        out += [(m.start(), 0, m.end()) for m in ASSIGN.finditer(doc) if m.end(1) - m.start(1) >= 6]
    if b"AKIA" in doc:
        out += [(m.start(), 1, m.end()) for m in ACCESS.finditer(doc) if m.end() - m.start() >= 20]
    return sorted(out + [(a, 2, b) for a, b in hex_runs])


def doc_spans(doc: bytes, hex_runs: list, runs: list) -> list[tuple[int, int, int, int, int, list[int]]]:
    """Base spans and candidates of one text, in bytes: (start, kind, stop, stratum, own bin, twins' bins)."""
    out = [(a, k, b, 0, 0, []) for a, k, b in base_spans(doc, hex_runs)]
    out += [(a, 3, b, sum(b - a > x for x in STRATA), *own_and_twins(doc, a, b)) for a, b in runs]
    return sorted(out)


def spans_in(col: pa.Array) -> Iterator[list[tuple[int, int, int, int, int, list[int]]]]:
    """Spans of every text of a column, in code points."""
    for _, data, bounds in text_blocks(col):
        hexes, runs = runs_of(_HEX, data, bounds, HEX_LEAST), runs_of(_RUN, data, bounds, SHORTEST)
        raw = data.tobytes()
        for i, (a, b) in enumerate(zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True)):
            doc = raw[a:b]
            found = doc_spans(doc, hexes.get(i, []), runs.get(i, []))
            if found and not doc.isascii():
                at = np.cumsum((data[a:b] & 0xC0) != 0x80)
                at = np.concatenate([[0], at])
                found = [(int(at[s]), k, int(at[e]), *rest) for s, k, e, *rest in found]
            yield found


def _scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    names = ("start", "kind", "stop", "stratum", "own", "twins")
    kind = pa.list_(pa.struct([(n, pa.list_(pa.int32()) if n == "twins" else pa.int32()) for n in names]))
    for batch in batches:
        spans, sums, counts = [], [], []
        for found in spans_in(batch.column(1)):
            spans.append([dict(zip(names, x, strict=True)) for x in found])
            counts.append([sum(x[1] == k for x in found) for k in range(3)])
            sums.append(hashlib.sha256(",".join(f"{KINDS[k]}:{s}:{e}" for s, k, e, *_ in found if k < 3).encode()).hexdigest())
        n = np.array(counts, np.int64).reshape(-1, 3)
        yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(n[:, k]) for k in range(3)), pa.array(sums, pa.string()), pa.array(spans, kind)], names=["doc_id", "n_assign", "n_access", "n_hex", "base_sha256", "found"])


def scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    return docs.select(docs[id_col].cast("long"), docs[text_col].cast("string")).mapInArrow(_scan, f"doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, found {_SPAN}")


def lowest_cut(own: Counter, twins: Counter, level: float) -> int | None:
    """The lowest bin from which on runs are discoveries at this level; None if there is none."""
    n, m, above, natural, best = sum(own.values()), sum(twins.values()), 0, 0, None
    for t in sorted({*own, *twins}, reverse=True):
        above, natural = above + own[t], natural + twins[t]
        if above and (1 + natural) / (1 + m) * n / above <= level:
            best = t
    return best


def cuts(scanned: DataFrame, level: float = LEVEL) -> list[int]:
    """The lowest bin of a discovery in each stratum; 1, which no run reaches, where none can be told."""
    x = scanned.select(F.explode(F.filter("found", lambda x: x["kind"] == 3)).alias("x"))
    runs = x.select("x.stratum", F.lit(0).alias("who"), F.col("x.own").alias("bin")).union(x.select("x.stratum", F.lit(1), F.explode("x.twins")))
    counts = [[Counter(), Counter()] for _ in range(len(STRATA) + 1)]
    for r in runs.groupBy("stratum", "who", "bin").agg(F.count("*").alias("n")).collect():
        counts[r.stratum][r.who][r.bin] = r.n
    out = [lowest_cut(own, twins, level) for own, twins in counts]
    mute = [g for g, t in enumerate(out) if t is None]
    pooled = lowest_cut(sum((counts[g][0] for g in mute), Counter()), sum((counts[g][1] for g in mute), Counter()), level)
    return [(1 if pooled is None else pooled) if t is None else t for t in out]


def found_spans(scanned: DataFrame, cut: list[int]):
    """The spans that count: base ones and discoveries."""
    bar = F.array(*[F.lit(c) for c in cut])
    return F.filter("found", lambda x: (x["kind"] < 3) | (x["own"] >= F.get(bar, x["stratum"])))


def secret_report(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    scanned = written(scan(docs, id_col, text_col), "secret-spans")
    names = F.array(*[F.lit(k) for k in KINDS])
    told = F.transform(found_spans(scanned, cuts(scanned)), lambda x: F.concat_ws(":", F.get(names, x["kind"]), x["start"], x["stop"]))
    return scanned.select("doc_id", "n_assign", "n_access", "n_hex", "base_sha256", F.array_join(told, ",").alias("spans"))


def _hide(text_at: int, cut: list[int], mark: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            col, out = batch.column(text_at), []
            for i, found in enumerate(spans_in(col)):
                text = col[i].as_py()
                good = [(s, e) for s, k, e, g, own, _ in found if k < 3 or own >= cut[g]]
                if good:
                    parts, end = [], 0
                    for s, e in good:
                        if s >= end:
                            parts += [text[end:s], mark]
                        end = max(end, e)
                    text = "".join([*parts, text[end:]])
                out.append(text)
            yield pa.RecordBatch.from_arrays([pa.array(out, col.type) if k == text_at else c for k, c in enumerate(batch.columns)], schema=batch.schema)

    return run


def hide_secrets(docs: DataFrame, text_col: str = "text", mark: str = "[secret]") -> DataFrame:
    """``docs`` with every secret replaced by a mark; first the counts for the control, then the texts, both map-only."""
    cut = cuts(scan(docs.select(F.lit(0).alias("doc_id"), text_col), "doc_id", text_col))
    return docs.mapInArrow(_hide(docs.columns.index(text_col), cut, mark), docs.schema)


def op7(spark, sf_dir):
    return secret_report(table(spark, sf_dir, "documents"))
