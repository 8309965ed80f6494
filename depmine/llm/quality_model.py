"""Quality classifier (operator 6): hashed word n-grams, logistic regression, FTRL-proximal.

A document's features are its words, its pairs of neighbouring words, the
shapes of its words (letters by case, digits, other bytes; runs shortened) and
pairs of shapes (a word followed by itself is one feature whatever the word), each hashed into ``2**bits`` weights; a feature that occurs
k times of n has the value k / sqrt(n), so a score is one sparse dot product.

Training reads a bounded sample of labelled documents (``frames.sampled``; the
bounds are parameters); scoring covers every whole text.  The weights are
``2**bits`` floats whatever the input, so they are broadcast.

Defined cases: null or empty text has no features and gets the score of the
bias alone; labels that are null or neither 0 nor 1, and those of a doc_id that
is labelled both ways, are not learned from; without any labelled row every
score is 0.5; repeated rows are scored each.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from depmine.llm import text as tx
from depmine.llm.frames import raw_text, sampled

_SHAPE = np.arange(256, dtype=np.uint8)
_SHAPE[97:123] = ord("a")
_SHAPE[65:91] = ord("A")
_SHAPE[48:58] = ord("9")
_SHAPE[128:] = ord("a")


def features(texts: list[bytes], bits: int) -> tuple[np.ndarray, np.ndarray]:
    """Feature numbers of all texts, and where each text's features begin (with the end)."""
    w = tx.Words(texts)
    n, first = len(w), w.first
    shape = _SHAPE[w.buf]
    keep = np.ones(len(shape), dtype=bool)
    keep[1:] = (shape[1:] != shape[:-1]) | ((shape[1:] != 97) & (shape[1:] != 65) & (shape[1:] != 57))
    at = np.zeros(len(shape) + 1, dtype=np.int64)
    np.cumsum(keep, out=at[1:])
    p = tx.Prefix(shape[keep])
    start = w.start
    shapes = p.of(at[start] - (~keep[start]), at[w.end]) if n else np.zeros(0, np.uint64)
    words = w.hash
    pair = tx.within(first, n, 2)
    four = np.zeros((4, n), dtype=np.uint64)
    four[0], four[1] = tx.mix(words + tx.U(1)), tx.mix(shapes + tx.U(2))
    if n > 1:
        four[2, :-1] = np.where(words[:-1] == words[1:], tx.U(1 << 63), tx.mix(words[:-1] * tx._C1 + words[1:]))
        four[3, :-1] = tx.mix(shapes[:-1] * tx._C3 + shapes[1:])
    valid = np.stack([np.ones(n, bool), np.ones(n, bool), pair, pair]).T.ravel()
    flat = (four.T.ravel() >> tx.U(64 - bits)).astype(np.int32)
    total = np.zeros(4 * n + 1, dtype=np.int64)
    np.cumsum(valid, out=total[1:])
    return flat[valid], total[4 * first]


@dataclass
class Model:
    weights: np.ndarray
    bias: float
    bits: int

    def scores(self, texts: list[bytes]) -> np.ndarray:
        out = np.zeros(len(texts))
        for a, b in tx.chunks(texts):
            ids, first = features(texts[a:b], self.bits)
            out[a:b] = tx.group_sums(self.weights[ids].astype(np.float64), first) / np.sqrt(np.maximum(np.diff(first), 1))
        return 1 / (1 + np.exp(-np.clip(out + self.bias, -35, 35)))


def fit(texts: list[bytes], labels: np.ndarray, bits: int = 18, passes: int = 4, alpha: float = 0.3, beta: float = 1.0, l1: float = 0.02, l2: float = 1.0) -> Model:
    """FTRL-proximal, one document at a time; classes weigh the same in total."""
    n = 1 << bits
    z, g2 = np.zeros(n + 1), np.zeros(n + 1)
    labels = np.asarray(labels)
    share = np.bincount(labels, minlength=2) / max(1, len(labels))
    rows = []
    for text, y in zip(texts, labels, strict=True):
        ids, first = features([text], bits)
        ids, counts = np.unique(ids, return_counts=True)
        rows.append((np.append(ids, n), np.append(counts / np.sqrt(max(1, first[-1])), 1.0), y))

    def weights(i):
        zi = z[i]
        return np.where(np.abs(zi) <= l1, 0.0, -(zi - np.sign(zi) * l1) / ((beta + np.sqrt(g2[i])) / alpha + l2))

    order = np.random.default_rng(7)
    for _ in range(passes):
        for k in order.permutation(len(rows)):
            i, x, y = rows[k]
            w = weights(i)
            p = 1 / (1 + np.exp(-np.clip(w @ x, -35, 35)))
            g = (p - y) * x * (0.5 / share[y] if share[y] else 1.0)
            grown = g2[i] + g * g
            z[i] += g - (np.sqrt(grown) - np.sqrt(g2[i])) / alpha * w
            g2[i] = grown
    every = weights(np.arange(n + 1))
    return Model(every[:n].astype(np.float32), float(every[n]), bits)


def train(docs: DataFrame, labels: DataFrame, learn: Column, bound: int = 6000, most_bytes: int = 32 << 20, **options) -> Model:
    """Fit on at most ``bound`` documents, of ``most_bytes`` in all, that rows of labels (doc_id, quality) for which ``learn`` holds mark."""
    known = labels.where(learn & F.col("quality").isin(0, 1)).groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.min("quality").alias("quality"), F.max("quality").alias("other"))
    marked = raw_text(docs).join(known.where("quality = other").select("doc_id", F.col("quality").cast("int").alias("quality")), "doc_id")
    rows = sampled(marked, bound, most_bytes).toPandas().sort_values(["doc_id", "text"])
    return fit([bytes(t) for t in rows["text"]], rows["quality"].to_numpy(dtype=np.int64), **options)


def score(docs: DataFrame, model: Model, *keep: str) -> DataFrame:
    """doc_id, the columns ``keep``, score and predicted of every whole text."""
    spark = docs.sparkSession
    src = raw_text(docs, *keep)
    sent = spark.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            s = sent.value.scores(batch.column("text").to_pylist())
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *(batch.column(c) for c in keep), pa.array(s), pa.array((s >= 0.5).astype(np.int32))], names=["doc_id", *keep, "score", "predicted"])

    kinds = dict(src.dtypes)
    return src.mapInArrow(run, ", ".join(["doc_id long", *(f"`{c}` {kinds[c]}" for c in keep), "score double", "predicted int"]))
