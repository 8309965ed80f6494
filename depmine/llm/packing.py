"""Sequence packing by vector bin packing (operator 3).

Each item - the rest of a document once its full sequences are cut off - has a
demand in three dimensions: tokens, segments and loss-bearing tokens.  One bin
is open at a time; the item that fits and has the largest dot product of its
demand with the bin's remaining room (each dimension as a share of its limit)
goes in.  Where nothing fits, a document may be cut (``cut=True``): the item
with the largest dot product is cut to the room that is left, so bins close
full.  The last tokens of a block go to sequences whose lengths are powers of
two, which are not padded.

Every task packs the documents it reads in blocks of ``block`` items, so memory
is bounded and nothing is shuffled; a block leaves no padding as long as cutting
is allowed and the segment limit is not met, so global placement could not do
better.  A sequence is named by its task and its number there; tasks read the
same rows again when they are repeated.

Defined cases: null text is empty and has the closing id only; repeated rows are
packed each; a table without rows gives no rows.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame

from depmine.llm import text as tx
from depmine.llm.frames import raw_text


@dataclass(frozen=True)
class Limits:
    tokens: int = 2048
    segments: int = 512
    loss: int = 2048


#: Classes of bytes: white space 0, ASCII letters and digits 1, other ASCII 2, apostrophe and all else 3.
_CLASS = np.full(256, 3, dtype=np.uint8)
_CLASS[:128] = 2
_CLASS[[*range(48, 58), *range(65, 91), *range(97, 123)]] = 1
_CLASS[tx.SPACE] = 0
_CLASS[ord("'")] = 3


def _parts(buf: np.ndarray, cut: bool) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends of what the tokenizer surely reads apart: words, cut (where ``cut``) between ASCII letters or digits and other ASCII characters but the apostrophe."""
    kind = _CLASS[buf]
    edge = np.zeros(len(buf) + 1, dtype=bool)
    edge[0] = edge[-1] = True
    edge[1:-1] = (kind[1:] == 0) != (kind[:-1] == 0)
    if cut:
        edge[1:-1] |= (kind[1:] + kind[:-1] == 3) & (kind[1:] != 0) & (kind[:-1] != 0)
    at = np.flatnonzero(edge)
    start, end = at[:-1], at[1:]
    word = kind[start] != 0
    return start[word], end[word]


class Encoder:
    """Ids of texts, through a bounded cache from the hash of a word to its ids.

    The tokenizer drops white space and never joins characters across it, nor
    across the cuts of ``_parts``, so a text's ids are its parts' ids one after
    another.  Words are found by their hashes and then compared with the cached
    word itself; where two different words ever share a hash, the chunk's texts
    go to the tokenizer as they are.
    """

    def __init__(self, path: str, room: int = 600_000):
        import os

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer, self.room = Tokenizer.from_file(path), room
        self._clear()

    def _clear(self) -> None:
        self.keys, self.first, self.size, self.flat = np.zeros(0, tx.U), np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, "<u4")
        self.word, self.length, self.bytes = np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.uint8)

    def ids(self, texts: list[bytes], closing: int) -> Iterator[np.ndarray]:
        """The ids of each text, with the closing id."""
        for a, b in tx.chunks(texts, 1 << 21):
            yield from self._chunk(texts[a:b], closing)

    def _chunk(self, texts: list[bytes], closing: int) -> Iterator[np.ndarray]:
        buf, at = tx.joined(texts)
        special = any(b"<|" in t for t in texts)  # the names of special tokens hold cuts, and their letters' case counts
        low = buf if special else tx.LOWER[buf]
        start, end = _parts(low, not special)
        key, one, number = np.unique(tx.Prefix(low).of(start, end), return_index=True, return_inverse=True)
        close = np.array([closing], dtype="<u4")
        place = self._places(key, low, start[one], end[one]) if self._alike(low, start, end - start, low, start[one][number], (end - start)[one][number]) else None
        if place is None:
            for t in texts:
                yield np.append(np.array(self.tokenizer.encode(t.decode("utf-8", "replace"), add_special_tokens=False).ids, dtype="<u4"), close)
            return
        size, first = self.size[place][number], self.first[place][number]
        upto = np.cumsum(size)
        all_ids = self.flat[np.repeat(first - upto + size, size) + np.arange(upto[-1] if len(upto) else 0)]
        ends = np.concatenate(([0], upto))[np.searchsorted(start, at)].tolist()
        for a, b in zip(ends[:-1], ends[1:], strict=True):
            yield np.concatenate((all_ids[a:b], close))

    @staticmethod
    def _alike(buf: np.ndarray, start: np.ndarray, size: np.ndarray, other: np.ndarray, at: np.ndarray, length: np.ndarray) -> bool:
        return bool((size == length).all()) and bool(tx.same_bytes(buf, start, other, at, size).all())

    def _places(self, key: np.ndarray, low: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray | None:
        """Where in the cache the words low[start:end] are, by key; None if a cached word of that key is another."""
        if len(self.keys) > self.room:
            self._clear()
        place = np.searchsorted(self.keys, key)
        known = np.zeros(len(key), dtype=bool)
        inside = place < len(self.keys)
        known[inside] = self.keys[place[inside]] == key[inside]
        at = place[known]
        if not self._alike(low, start[known], (end - start)[known], self.bytes, self.word[at], self.length[at]):
            return None
        if not known.all():
            new = ~known
            raw = low.tobytes()
            words = [raw[a:b] for a, b in zip(start[new].tolist(), end[new].tolist(), strict=True)]
            ids, size = self._encode([w.decode("utf-8", "replace") for w in words])
            length = (end - start)[new]
            order = np.argsort(keys := np.concatenate((self.keys, key[new])), kind="stable")
            self.first = np.concatenate((self.first, len(self.flat) + np.cumsum(size) - size))[order]
            self.word = np.concatenate((self.word, len(self.bytes) + np.cumsum(length) - length))[order]
            self.length, self.size = np.concatenate((self.length, length))[order], np.concatenate((self.size, size))[order]
            self.keys, self.flat, self.bytes = keys[order], np.concatenate((self.flat, ids)), np.concatenate((self.bytes, np.frombuffer(b"".join(words), dtype=np.uint8)))
            place = np.searchsorted(self.keys, key)
        return place

    def _encode(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of words, encoded all at once, and how many each has; an id belongs to the word that its first character lies in."""
        found = self.tokenizer.encode(" ".join(words), add_special_tokens=False)
        begin = np.zeros(len(words) + 1, dtype=np.int64)
        np.cumsum(np.fromiter((len(w) + 1 for w in words), dtype=np.int64, count=len(words)), out=begin[1:])
        ids = np.array(found.ids, dtype="<u4")
        return ids, np.diff(np.searchsorted(np.fromiter((o[0] for o in found.offsets), dtype=np.int64, count=len(ids)), begin))


_encoders: dict[str, Encoder] = {}


def encoder(path: str) -> Encoder:
    """One encoder for each process and vocabulary, so that tasks share the cache."""
    if path not in _encoders:
        _encoders[path] = Encoder(path)
    return _encoders[path]


def pack(tokens: np.ndarray, loss: np.ndarray, limits: Limits = Limits(), cut: bool = True, block: int = 2048) -> Iterator[tuple[int, int, int, int, int]]:
    """Pieces (item, start in the item, length, sequence, offset there) of items with so many tokens and loss-bearing tokens.

    A cut piece counts loss-bearing tokens in proportion, rounded up.
    """
    full = limits.tokens
    number = 0
    items: list[list[float]] = []
    for i, (n, m) in enumerate(zip(tokens.tolist(), loss.tolist(), strict=True)):
        start = 0
        rate = m / n if n else 0.0
        while cut and n - start >= full and rate * full <= limits.loss:
            yield i, start, full, number, 0
            number += 1
            start += full
        if n > start or n == 0:
            items.append([i, start, n - start, rate])
    for at in range(0, len(items), block):
        for i, start, length, sequence, offset in _block(items[at : at + block], limits, cut, number, at + block >= len(items)):
            yield int(i), int(start), int(length), sequence, offset
            number = max(number, sequence + 1)


def _block(items: list[list[float]], limits: Limits, cut: bool, number: int, last: bool) -> Iterator[tuple]:
    which, start, left, rate = (np.array(x) for x in zip(*items, strict=True))
    start, left = start.astype(np.int64), left.astype(np.int64)
    top = np.array([limits.tokens, limits.segments, limits.loss], dtype=np.float64)
    alive = np.ones(len(left), dtype=bool)
    held: list[tuple] = []  # of the open bin
    while alive.any():
        room = top.copy()
        used = 0
        held.clear()
        while alive.any():
            need = np.stack([left, np.ones(len(left)), np.ceil(left * rate)])
            gain = np.where(alive, ((need / top[:, None]) * (room / top)[:, None]).sum(axis=0), -1.0)
            fits = alive & (need <= room[:, None]).all(axis=0)
            if fits.any():
                k = int(np.where(fits, gain, -1.0).argmax())
                take = int(left[k])
            else:
                k = int(gain.argmax())
                most = min(room[0], np.floor(room[2] / rate[k]) if rate[k] else room[0]) if cut else 0
                take = int(most) if room[1] >= 1 else 0
                if take < 1:
                    if used:
                        break
                    take = int(left[k])  # nothing may be cut: the item has a sequence of its own, over the limits
            held.append((which[k], start[k], take, used))
            used += take
            room -= np.array([take, 1, np.ceil(take * rate[k])])
            start[k] += take
            left[k] -= take
            if left[k] <= 0:
                alive[k] = False
            if room[0] <= 0:
                break
        if used < limits.tokens and cut:
            number = yield from _powers_of_two(held, number)
        else:
            for w, s, n, at in held:
                yield w, s, n, number, at
            number += 1


def _powers_of_two(held: list[tuple], number: int) -> Iterator[tuple]:
    """The pieces of a bin that is not full, cut again so that each sequence's length is a power of two."""
    total = sum(h[2] for h in held)
    size = 1 << max(0, total.bit_length() - 1)
    at = 0
    for w, s, n, _ in held:
        if n == 0:
            yield w, s, 0, number, at
        while n:
            take = min(n, size - at)
            yield w, s, take, number, at
            s, n, at, total = s + take, n - take, at + take, total - take
            if at == size:
                number, at = number + 1, 0
                size = 1 << max(0, total.bit_length() - 1)
    return number + (at > 0)


SCHEMA = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"


def packed(docs: DataFrame, tokenizer: str, closing: int = 1, limits: Limits = Limits(), block: int = 2048) -> DataFrame:
    """One row for each piece of each document's ids. All of a document's tokens bear loss."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = encoder(tokenizer)
        base = TaskContext.get().partitionId() << 36

        for batch in batches:
            ids = batch.column("doc_id").to_pylist()
            texts = batch.column("text")
            for at in range(0, len(texts), block):
                arrays = list(own.ids(texts[at : at + block].to_pylist(), closing))
                size = np.array([len(a) for a in arrays], dtype=np.int64)
                out: list[tuple] = []
                top = -1
                for i, start, length, sequence, offset in pack(size, size, limits, block=block):
                    crc = zlib.crc32(arrays[i][start : start + length].tobytes())
                    out.append((ids[at + i], start, length, crc, int(size[i]), base + sequence, offset))
                    top = max(top, sequence)
                base += top + 1
                del arrays
                tx.relax()
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*out, strict=True)], names=[c.split()[0] for c in SCHEMA.split(", ")])

    return raw_text(docs).mapInArrow(run, SCHEMA)
