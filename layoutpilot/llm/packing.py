"""Best-two-fit packing of tokenised documents into sequences of a fixed length.

Lengths are whole numbers up to the capacity, so all there is to decide is how many bins hold which multiset of lengths.

1. Each partition is tokenised where it lies and its pieces are written, numbered within their length.
2. The counts per length (at most ``capacity`` numbers, however many documents) are packed: a bin is filled greedily with
   the longest waiting length that fits; then its smallest piece is exchanged for two waiting ones that fill the widened gap
   better, as long as that helps. A filling is repeated while its lengths last, so there are as many steps
   as lengths, not as bins.
3. Every piece finds its bin from its number within its length, map-only.

So the packing is that of all documents at once, without meeting them anywhere. Token ids come from the vocabulary of
``byte_bpe_50k`` by tiktoken, which gives the ids of tokenizers several times faster (held together in the tests). A
text that spells the special token, or that holds a very long run without or of nothing but white space (where tiktoken
fails or is slow), goes through tokenizers itself.

Defined results: null text is empty (its end mark alone is packed); repeated rows are packed each; rows without id are packed
with a null doc_id; an empty table gives an empty table; texts of any length are cut into whole pieces, the first one taking the
remainder; of the input only the id and the text are read, so other columns may have any name.
"""

from __future__ import annotations

import re
import zlib
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from layoutpilot.llm.common import table, written

SCHEMA = "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long"
_PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long, part int, nth long"
#: Pieces in one output batch.
CHUNK = 65_536
END = 2
#: Runs of so many characters, all white space or all other, go to tokenizers.
LONG = 50_000
RUNS = re.compile(r"\s+|\S+")
_encoders: dict[str, object] = {}


def encoder(name: str = "byte_bpe_50k"):
    """A function from texts to arrays of ids; vocabularies are read once per worker from the installed package."""
    if name not in _encoders:
        import base64

        from layoutpilot import _tokenizer_assets
        import tiktoken
        from tokenizers import Tokenizer

        with open(_tokenizer_assets.path(f"{name}.tiktoken"), "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        fast = tiktoken.Encoding(name, pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
        exact: list = []

        def encode(text: str) -> list[int]:
            if "<|endoftext|>" not in text and not (len(text) > LONG and any(m.end() - m.start() > LONG for m in RUNS.finditer(text))):
                return fast.encode_ordinary(text)
            if not exact:
                exact.append(Tokenizer.from_file(_tokenizer_assets.path(f"{name}.json")))
            return exact[0].encode(text, add_special_tokens=False).ids

        _encoders[name] = encode
    return _encoders[name]


def _largest(mask: int, most: int) -> int:
    """The largest length in the mask that is at most ``most``; 0 if none."""
    return max((mask & ((2 << most) - 1)).bit_length() - 1, 0) if most > 0 else 0


def _best_pair(mask: int, count: list[int], room: int, above: int) -> tuple[int, int]:
    """Two waiting lengths with the largest sum in (above, room]; (0, 0) if none."""
    best, pair, a = above, (0, 0), _largest(mask, room // 2)
    while a:
        b = _largest(mask, room - a)
        if b == a and count[a] < 2:
            b = _largest(mask, a - 1)
        if a + b > best and b:
            best, pair = a + b, (a, b)
            if best == room:
                break
        a = _largest(mask, a - 1)
    return pair


def best_two_fit(count: list[int], capacity: int) -> list[tuple[list[int], int]]:
    """Fillings for pieces counted by length: (lengths, longest first; how many bins are filled so)."""
    count = list(count)
    mask = sum(1 << k for k, c in enumerate(count) if c and k)
    out: list[tuple[list[int], int]] = []

    def take(k: int, n: int = 1) -> None:
        nonlocal mask
        count[k] -= n
        if not count[k]:
            mask &= ~(1 << k)

    def give(k: int) -> None:
        nonlocal mask
        count[k] += 1
        mask |= 1 << k

    while mask:
        held, gap = [], capacity
        while k := _largest(mask, gap):
            held.append(k)
            take(k)
            gap -= k
        while gap and mask:
            small = held[-1]
            a, b = _best_pair(mask, count, gap + small, small)
            if not a:
                break
            take(a)
            take(b)
            give(small)
            held[-1:] = [a, b]
            held.sort(reverse=True)
            gap += small - a - b
        use = Counter(held)
        more = min(count[k] // n for k, n in use.items())
        for k, n in use.items():
            if more:
                take(k, more * n)
        out.append((held, 1 + more))
    return out


def _tokenise(capacity: int, vocabulary: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        encode, part = encoder(vocabulary), TaskContext.get().partitionId()
        seen = [0] * (capacity + 1)
        rows: list[tuple] = []

        def batch_of() -> pa.RecordBatch:
            kinds = (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int64())
            names = [x.split()[0] for x in _PIECES.split(", ")]
            return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], names=names)

        for batch in batches:
            for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                tokens = np.array([*encode(text.as_py() or ""), END], "<u4")
                n, start, piece = len(tokens), 0, 0
                while start < n:
                    size = capacity if (n - start) % capacity == 0 else (n - start) % capacity
                    rows.append((doc_id, piece, start, size, zlib.crc32(tokens[start : start + size].tobytes()), part, seen[size]))
                    seen[size] += 1
                    start, piece = start + size, piece + 1
                if len(rows) >= CHUNK:
                    yield batch_of()
                    rows.clear()
        if rows:
            yield batch_of()

    return run


def _places(fillings: list[tuple[list[int], int]], capacity: int) -> dict[int, tuple[np.ndarray, ...]]:
    """For each length: where its runs of numbers start, and of each run the first bin, pieces in a bin, offset of the first of them."""
    runs: dict[int, list[tuple[int, int, int, int]]] = {}
    used, first = [0] * (capacity + 1), 0
    for held, bins in fillings:
        at = 0
        for k, n in Counter(held).items():  # in order of first sight: longest first, equal ones side by side
            runs.setdefault(k, []).append((used[k], first, n, at))
            used[k] += bins * n
            at += k * n
        first += bins
    return {k: tuple(np.array(c, np.int64) for c in zip(*v, strict=True)) for k, v in runs.items()}


def _place(places: dict[int, tuple[np.ndarray, ...]]):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            length, number = batch.column(3).to_numpy(), batch.column(5).to_numpy()
            bins, offsets = np.empty(len(length), np.int64), np.empty(len(length), np.int64)
            for k in np.unique(length).tolist():
                own = np.flatnonzero(length == k)
                lows, first, per, at = places[k]
                j = np.searchsorted(lows, number[own], side="right") - 1
                inside = number[own] - lows[j]
                bins[own], offsets[own] = first[j] + inside // per[j], at[j] + inside % per[j] * k
            yield pa.RecordBatch.from_arrays([*batch.columns[:5], pa.array(bins), pa.array(offsets)], names=["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"])

    return run


def packed_pieces(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", capacity: int = 1024, vocabulary: str = "byte_bpe_50k") -> DataFrame:
    pieces = written(docs.select(docs[id_col].cast("long"), docs[text_col].cast("string")).mapInArrow(_tokenise(capacity, vocabulary), _PIECES), "packing-pieces")
    # numbers within a length over all partitions: one small row for each partition and length
    per = pieces.groupBy("part", "length").agg(F.count("*").alias("c"))
    before = F.sum("c").over(Window.partitionBy("length").orderBy("part").rowsBetween(Window.unboundedPreceding, -1))
    per = written(per.withColumn("before", F.coalesce(before, F.lit(0))), "packing-counts")
    counts = [0] * (capacity + 1)
    for r in per.groupBy("length").agg(F.sum("c").alias("c")).collect():  # at most ``capacity`` rows
        counts[r.length] = r.c
    places = _places(best_two_fit(counts, capacity), capacity)
    # this table grows with the partitions: it is never broadcast, and the pieces are some 50 bytes each
    numbered = pieces.join(per.drop("c").hint("merge"), ["part", "length"]).select("doc_id", "piece", "start", "length", "ids_crc32", (F.col("before") + F.col("nth")).alias("number"))
    return numbered.mapInArrow(_place(places), SCHEMA)


def op1(spark, sf_dir):
    return packed_pieces(table(spark, sf_dir, "documents"))
