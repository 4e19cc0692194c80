"""Toxicity by multiple-instance learning: a document is toxic if any of its sentences is.

Each sentence has a logistic score over its words; the document's score is their noisy-or. Both are trained together
from document labels only, so the sentence scores locate what made a document toxic.

The model is fitted on the driver from a bounded sample of the labelled rows that may be learnt from: ``TRAIN_TOXIC`` and
``TRAIN_CLEAN`` ids by their hash order, of each one text (the least of repeated ones) and only texts of up to
``TRAIN_CHARS`` characters, so that rows and bytes on the driver have a bound. Scoring reads every whole text, map-only. Inputs of a score are the
words of the text and the heads of longer words, nothing else.

Defined results: null and empty texts get the score of no sentence, 0; repeated rows come back each; an id with
both labels counts as either; without labels of both kinds every score is 0; very long texts are scored whole; an empty table gives
an empty one; of the input only id, text and label are read, so other columns may have any name.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from layoutpilot.llm.common import table
from layoutpilot.llm.textbytes import FOLDED, edges_of, prefix_sums, span_hashes, text_blocks

#: Bounds of the fitting sample, in documents and in characters of each.
TRAIN_TOXIC, TRAIN_CLEAN, TRAIN_CHARS = 1500, 2500, 32_768
EPOCHS, RATE, DECAY, LEAST_DOCS = 200, 0.1, 1e-5, 3
#: A word is a feature if its log-likelihood ratio for the toxic label is this large.
EVIDENCE = 24.0
THRESHOLD = 0.3
HEADS = (4, 5)
_U = np.uint64
_WORD = np.zeros(256, bool)
_WORD[128:] = True
_WORD[65:91] = _WORD[97:123] = True
_STOP = np.zeros(256, bool)
_STOP[list(b".!?\n")] = True


@dataclass
class Model:
    words: np.ndarray  # sorted hashes
    weights: np.ndarray
    bias: float

    def lookup(self, hashes: np.ndarray) -> np.ndarray:
        at = np.searchsorted(self.words, hashes)
        at[at == len(self.words)] = 0
        return np.where(self.words[at] == hashes, at, -1) if len(self.words) else np.full(len(hashes), -1)


def sentences(data: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(hash of each feature, its sentence, the text of each sentence, where each sentence starts in bytes). Features are
    the words and their first ``HEADS`` bytes, for inflected words. Only sentences with words count."""
    starts, stops = edges_of(_WORD[data], bounds)
    if not len(starts):
        return np.empty(0, _U), starts, np.empty(0, np.int64), np.empty(0, np.int64)
    text = np.searchsorted(bounds, starts, side="right") - 1
    mark = np.cumsum(_STOP[data])[starts]
    new = np.concatenate([[True], (mark[1:] != mark[:-1]) | (text[1:] != text[:-1])])
    sent = np.cumsum(new) - 1
    total = prefix_sums(FOLDED, data)
    long = [stops - starts > k for k in HEADS]
    hashes = [span_hashes(total, starts, stops), *(span_hashes(total, starts[x], starts[x] + k) ^ _U(k) for x, k in zip(long, HEADS, strict=True))]
    return np.concatenate(hashes), np.concatenate([sent, *(sent[x] for x in long)]), text[new], starts[new]


def _sigmoid(z: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(z, -40, 40)))


def _evidence(hits: np.ndarray, df: np.ndarray, toxic: float, n: int) -> np.ndarray:
    """Log-likelihood ratio of a word's being more frequent in toxic documents; 0 where it is not."""
    xlogx = lambda x, e: np.where(x > 0, x * np.log(np.maximum(x, 1e-12) / e), 0)
    share = toxic / n
    g = 2 * (xlogx(hits, df * share) + xlogx(df - hits, df * (1 - share)) + xlogx(toxic - hits, (n - df) * share + 1e-12) + xlogx(n - toxic - df + hits, (n - df) * (1 - share) + 1e-12))
    return np.where(hits > df * share, g, 0)


def fit(texts: list[str], labels: list[int]) -> Model:
    """Noisy-or regression by full-batch Adam over the words that the labels give evidence for."""
    none = Model(np.empty(0, _U), np.empty(0), -40.0)
    if not (0 < sum(labels) < len(labels)):
        return none
    parts, n_sent = [], 0
    for at, data, bounds in text_blocks(pa.array(texts, pa.large_string())):
        h, s, t, _ = sentences(data, bounds)
        parts.append((h, s + n_sent, t + at))
        n_sent += len(t)
    words, sent, doc = (np.concatenate([p[k] for p in parts]) for k in range(3))
    pairs = np.unique(np.stack([words, doc[sent].astype(_U)]), axis=1)
    y = np.array(labels, float)
    n_docs = len(y)
    vocab, first, df = np.unique(pairs[0], return_index=True, return_counts=True)
    hits = np.add.reduceat(y[pairs[1].astype(np.int64)], first)
    vocab = vocab[(df >= LEAST_DOCS) & (_evidence(hits, df, y.sum(), n_docs) >= EVIDENCE)]
    model = Model(vocab, np.zeros(len(vocab)), -5.0)
    at = model.lookup(words)
    ok = at >= 0
    once = np.unique(np.stack([sent[ok], at[ok]]), axis=1)
    sent, at = once
    w, b = model.weights, model.bias
    m1, m2, mb1, mb2 = np.zeros_like(w), np.zeros_like(w), 0.0, 0.0
    for step in range(1, EPOCHS + 1):
        p = _sigmoid(b + np.bincount(sent, w[at], minlength=n_sent))
        q = np.bincount(doc, np.log1p(-np.minimum(p, 1 - 1e-12)), minlength=n_docs)
        clear = np.exp(q)
        dq = np.where(y == 1, clear / np.maximum(1 - clear, 1e-6), -1.0)
        dz = -dq[doc] * p / n_docs
        g, gb = np.bincount(at, dz[sent], minlength=len(w)) + DECAY * w, dz.sum()
        m1, m2 = 0.9 * m1 + 0.1 * g, 0.999 * m2 + 0.001 * g * g
        mb1, mb2 = 0.9 * mb1 + 0.1 * gb, 0.999 * mb2 + 0.001 * gb * gb
        c1, c2 = 1 - 0.9**step, 1 - 0.999**step
        w = w - RATE * (m1 / c1) / (np.sqrt(m2 / c2) + 1e-8)
        b = b - RATE * (mb1 / c1) / (np.sqrt(mb2 / c2) + 1e-8)
    heavy = np.abs(w) > 1e-3
    return Model(vocab[heavy], w[heavy], float(b))


def _score(model: Model):
    schema = ["doc_id", "score", "worst_score", "worst_start"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i, data, bounds in text_blocks(batch.column(1)):
                n = len(bounds) - 1
                hashes, sent, doc, begin = sentences(data, bounds)
                score, worst, where = np.zeros(n), np.zeros(n), np.zeros(n, np.int64)
                if len(hashes):
                    at = model.lookup(hashes)
                    ok = at >= 0
                    once = np.unique(sent[ok] * np.int64(max(len(model.words), 1)) + at[ok])
                    s, a = np.divmod(once, max(len(model.words), 1))
                    p = _sigmoid(model.bias + np.bincount(s, model.weights[a], minlength=len(doc)))
                    score = 1 - np.exp(np.bincount(doc, np.log1p(-np.minimum(p, 1 - 1e-12)), minlength=n))
                    order = np.lexsort((-begin, p, doc))
                    last = np.flatnonzero(np.concatenate([doc[order][1:] != doc[order][:-1], [True]]))
                    top = order[last]
                    worst[doc[top]] = p[top]
                    chars = np.concatenate([[0], np.cumsum((data & 0xC0) != 0x80)])
                    where[doc[top]] = chars[begin[top]] - chars[bounds[doc[top]]]
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(i, n), pa.array(score), pa.array(worst), pa.array(where)], names=schema)

    return run


def learn(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic") -> Model:
    """Fit on the bounded sample of ``docs`` joined with ``labels``."""
    known = labels.where(F.col(label_col).isin(0, 1) & F.col(id_col).isNotNull()).select(F.col(id_col).alias("__id"), F.col(label_col).alias("__y"))
    order = F.xxhash64("__id")
    # ids are drawn before any text is read; the small draw then picks its rows from the documents
    drawn = [r for y, n in ((1, TRAIN_TOXIC), (0, TRAIN_CLEAN)) for r in known.where(F.col("__y") == y).distinct().orderBy(order, "__id").limit(n).collect()]
    y_of = {r["__id"]: r["__y"] for r in drawn}
    if not y_of:
        return fit([], [])
    fitting = docs.where(F.col(id_col).isin(list(y_of)) & (F.length(text_col) <= TRAIN_CHARS))
    rows = fitting.groupBy(F.col(id_col).alias("__id")).agg(F.min(text_col).alias("__text")).orderBy("__id").collect()
    return fit([r["__text"] for r in rows], [int(y_of[r["__id"]]) for r in rows])


def toxicity_scores(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, score, worst_score and worst_start (code point where the worst sentence's first word starts)."""
    return docs.select(docs[id_col].cast("long"), docs[text_col].cast("string")).mapInArrow(_score(model), "doc_id long, score double, worst_score double, worst_start long")


def op9(spark, sf_dir):
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    held = lambda c: F.crc32(F.col(c).cast("string").cast("binary")) % 4 == 2
    model = learn(docs, table(spark, sf_dir, "labels").where(~held("doc_id")))
    out = toxicity_scores(docs, model)
    return out.select("doc_id", F.coalesce(held("doc_id"), F.lit(False)).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"), "worst_score", "worst_start")
