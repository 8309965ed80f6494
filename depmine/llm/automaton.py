"""Suffix automata of reference texts: matching statistics and spans of known words.

For removal against a given reference (``known_spans``), each shard of the
reference is one automaton, built once, broadcast as arrays, and documents are
streamed through it, many side by side.  A shard has at most ``shard_words``
words, so one array set is bounded; words meet by 64-bit hash.  Against
the corpus itself this would stream all documents once for every shard, which
grows with the square of the corpus; ``word_repeats`` finds the same windows in
one pass instead.
"""

from __future__ import annotations

from collections.abc import Hashable, Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from depmine.llm import text as tx
from depmine.llm.frames import raw_text


class SuffixAutomaton:
    """Accepts every substring of the sequence it was extended by."""

    def __init__(self) -> None:
        self.next: list[dict] = [{}]
        self.link, self.length, self.last = [-1], [0], 0

    def extend(self, x: Hashable) -> None:
        new, at = len(self.next), self.last
        self.next.append({})
        self.length.append(self.length[at] + 1)
        self.link.append(0)
        while at >= 0 and x not in self.next[at]:
            self.next[at][x] = new
            at = self.link[at]
        if at >= 0:
            target = self.next[at][x]
            if self.length[target] == self.length[at] + 1:
                self.link[new] = target
            else:
                self.link[new] = self._split(at, target, x)
                self.link[target] = self.link[new]
        self.last = new

    def _split(self, at: int, target: int, x: Hashable) -> int:
        copy = len(self.next)
        self.next.append(dict(self.next[target]))
        self.length.append(self.length[at] + 1)
        self.link.append(self.link[target])
        while at >= 0 and self.next[at].get(x) == target:
            self.next[at][x] = copy
            at = self.link[at]
        return copy

    def matching_statistics(self, seq: Sequence[Hashable]) -> list[int]:
        """For each place, the length of the longest match that ends there."""
        state = size = 0
        out = []
        for x in seq:
            while state and x not in self.next[state]:
                state = self.link[state]
                size = self.length[state]
            if x in self.next[state]:
                state, size = self.next[state][x], size + 1
            out.append(size)
        return out


def shards(reference: Sequence[str], shard_words: int) -> list[list[list[bytes]]]:
    """Words ``[^\\x20\\x09-\\x0D]+`` of reference texts in groups of at most so many words (a longer text is a shard of its own)."""
    out: list[list[list[bytes]]] = []
    total = 0
    for text in reference:
        w = (text or "").encode().split()
        if not out or total + len(w) > shard_words:
            out.append([])
            total = 0
        out[-1].append(w)
        total += len(w)
    return out


class Packed:
    """An automaton over word numbers as sorted arrays, 12 bytes a transition and a state; texts are streamed side by side."""

    def __init__(self, texts: list[list[bytes]]):
        whole = tx.Words([b" ".join(t) for t in texts])
        self.words = np.unique(whole.hash)
        numbers, first = np.searchsorted(self.words, whole.hash).tolist(), whole.first.tolist()
        auto = SuffixAutomaton()
        for i in range(len(texts)):
            for x in numbers[first[i] : first[i + 1]]:
                auto.extend(x)
            auto.extend(-1 - i)  # parts texts: no document has it
        rows = [(state * (len(self.words) + 1) + x, target) for state, steps in enumerate(auto.next) for x, target in steps.items() if x >= 0]
        rows.sort()
        self.key, self.target = np.array([r[0] for r in rows], dtype=np.int64), np.array([r[1] for r in rows], dtype=np.int32)
        self.link, self.length = np.array(auto.link, dtype=np.int32), np.array(auto.length, dtype=np.int32)

    def statistics(self, w: tx.Words) -> np.ndarray:
        """For each word, how many words the longest match that ends there has."""
        at = np.minimum(np.searchsorted(self.words, w.hash), max(0, len(self.words) - 1))
        number = np.where(self.words[at] == w.hash, at, -1) if len(self.words) else np.full(len(w), -1)
        out = np.zeros(len(w), dtype=np.int32)
        counts = w.counts()
        order = np.argsort(-counts, kind="stable")
        first, counts = w.first[:-1][order], counts[order]
        state, size = np.zeros(len(order), dtype=np.int64), np.zeros(len(order), dtype=np.int32)
        for step in range(int(counts[0]) if len(counts) else 0):
            k = int(np.searchsorted(-counts, -step, side="left"))  # texts longer than step
            x, open_ = number[first[:k] + step], np.arange(k)
            unknown = x < 0
            state[:k][unknown] = size[:k][unknown] = 0
            open_ = open_[~unknown]
            while len(open_):
                key = state[open_] * (len(self.words) + 1) + x[open_]
                at = np.minimum(np.searchsorted(self.key, key), len(self.key) - 1)
                hit = self.key[at] == key
                on = open_[hit]
                state[on] = self.target[at[hit]]
                size[on] += 1
                back = open_[~hit]
                lost = state[back] == 0
                size[back[lost]] = 0
                open_ = back[~lost]
                state[open_] = self.link[state[open_]]
                size[open_] = self.length[state[open_]]
            out[first[:k] + step] = size[:k]
        return out


def known_spans(docs: DataFrame, reference: Sequence[str], width: int, shard_words: int = 200_000) -> DataFrame:
    """doc_id, spans: array of (start, end), the maximal runs of words covered by ``width`` words that a reference text has; one row for each row of docs."""
    spark = docs.sparkSession
    sent = [spark.sparkContext.broadcast(Packed(shard)) for shard in shards(reference, shard_words)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts, spans = batch.column("text").to_pylist(), []
            for a, b in tx.chunks(texts):
                w = tx.Words(texts[a:b])
                known = np.zeros(len(w), dtype=bool)
                for auto in sent:
                    known |= tx.covered(np.flatnonzero(auto.value.statistics(w) >= width) + 1 - width, width, len(w))
                edge = np.flatnonzero(np.diff(np.concatenate(([False], known, [False]))))
                # runs end with their text, even where the next text's begins
                cut = np.unique(np.concatenate((edge, w.first[:-1][(w.first[:-1] < len(w))][known[w.first[:-1][w.first[:-1] < len(w)]]])))
                begin = cut[cut < len(w)]
                begin = begin[known[begin]]
                end = np.append(cut, len(w))[np.searchsorted(cut, begin, side="right")]
                for d in range(b - a):
                    lo, hi = np.searchsorted(begin, w.first[d]), np.searchsorted(begin, w.first[d + 1])
                    spans.append([{"start": int(s - w.first[d]), "end": int(e - w.first[d])} for s, e in zip(begin[lo:hi], end[lo:hi], strict=True)])
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(spans, pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32())])))], names=["doc_id", "spans"])

    return raw_text(docs).mapInArrow(run, "doc_id long, spans array<struct<start:int,end:int>>")
