"""Removal of repeated word sequences (operator 2).

Words are ``[^\\x20\\x09-\\x0D]+``, unchanged.  Each word covered by a window of
``width`` words whose sequence also starts anywhere else, in the same document
or another, is removed; windows are judged on the input.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from depmine.llm import text as tx
from depmine.llm.frames import raw_text
from depmine.llm.repeats import Parse, Units, marked_repeats

SCHEMA = "doc_id long, n_words long, n_removed long, kept_sha256 string, kept binary"


def units(texts: list[bytes]) -> Units:
    w = tx.Words(texts)
    return Units(w.hash, w.first[:-1], w.first[1:])


def parse_of(width: int) -> Parse:
    reach = max(1, min(6, (width - 3) // 5))
    return Parse(width, gram=min(3, width - 2 * reach), reach=reach, spread=max(1, min(12, width // 3)))


def kept_words(buf: np.ndarray, start: np.ndarray, end: np.ndarray) -> bytes:
    """Words joined by one space."""
    if not len(start):
        return b""
    return b" ".join(buf[a:b].tobytes() for a, b in zip(start.tolist(), end.tolist(), strict=True))


def deduplicated(docs: DataFrame, width: int = 35, keep_text: bool = True) -> DataFrame:
    """SCHEMA of every document; ``kept``: the words that stay, joined by one space (null without keep_text)."""

    def finish(ids: list, texts: list[bytes], u: Units, starts: np.ndarray) -> pa.RecordBatch:
        gone = tx.covered(starts, width, len(u.values))
        w = tx.Words(texts, hashed=False)
        removed = tx.group_sums(gone.astype(np.int64), w.first)
        # bytes of kept words, each followed by the white space after it, as a space
        step = np.zeros(len(w.buf) + 1, dtype=np.int8)
        stay = ~gone
        step[w.start[stay]] += 1
        step[w.end[stay] + 1] -= 1
        mask = np.cumsum(step[:-1]).astype(bool)
        text = np.where(tx.SPACE[w.buf], np.uint8(32), w.buf)
        kept = [text[a:b][mask[a:b]].tobytes()[:-1] for a, b in zip(w.at[:-1].tolist(), w.at[1:].tolist(), strict=True)]
        return pa.RecordBatch.from_arrays(
            [
                pa.array(ids, pa.int64()),
                pa.array(w.counts(), pa.int64()),
                pa.array(removed, pa.int64()),
                pa.array([hashlib.sha256(k).hexdigest() for k in kept], pa.string()),
                pa.array(kept if keep_text else [None] * len(kept), pa.binary()),
            ],
            names=[c.split()[0] for c in SCHEMA.split(", ")],
        )

    return marked_repeats(raw_text(docs), units, parse_of(width), "all", finish, SCHEMA)
