"""Suffix-array style removal of repeated byte strings (operator 1), by prefix-free parsing.

Each byte covered by a string of ``width`` bytes that also starts earlier - in
a document of smaller doc_id, or earlier in the same document - is removed.
Overlaps count, strings never cross documents, and all are judged on the input.
The method and its steps are those of ``repeats``.

Defined cases: null text is empty; documents with the same doc_id are ordered by
their text, null ids come first; repeated rows are copies of one another, so all
but the first lose what they share; texts shorter than ``width`` stay whole; a
table without rows gives no rows; further columns are ignored.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from depmine.llm import text as tx
from depmine.llm.frames import raw_text
from depmine.llm.repeats import Parse, Units, marked_repeats

SCHEMA = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, kept binary"


def units(texts: list[bytes]) -> Units:
    buf, at = tx.joined(texts)
    return Units(buf, at[:-1], at[1:] - 1)


def parse_of(width: int) -> Parse:
    reach = max(1, min(14, (width - 8) // 6))
    return Parse(width, gram=min(8, width - 2 * reach), reach=reach, spread=max(1, min(32, width // 3)))


def deduplicated(docs: DataFrame, width: int = 100, keep_text: bool = True) -> DataFrame:
    """SCHEMA of every document; ``kept``: the bytes that stay (null without keep_text)."""

    def finish(ids: list, texts: list[bytes], u: Units, starts: np.ndarray) -> pa.RecordBatch:
        gone = tx.covered(starts, width, len(u.values))
        buf = np.frombuffer(b"\n".join([*texts, b""]), dtype=np.uint8)
        removed = tx.group_sums(gone.astype(np.int64), np.append(u.low, len(gone)))
        edge = gone.copy()
        edge[1:] &= ~gone[:-1]
        runs = tx.group_sums(edge.astype(np.int64), np.append(u.low, len(gone)))
        kept = [texts[i] if not removed[i] else buf[a:b][~gone[a:b]].tobytes() for i, (a, b) in enumerate(zip(u.low.tolist(), u.high.tolist(), strict=True))]
        return pa.RecordBatch.from_arrays(
            [
                pa.array(ids, pa.int64()),
                pa.array([len(t) for t in texts], pa.int64()),
                pa.array(removed, pa.int64()),
                pa.array(runs, pa.int64()),
                pa.array([hashlib.sha256(k).hexdigest() for k in kept], pa.string()),
                pa.array(kept if keep_text else [None] * len(kept), pa.binary()),
            ],
            names=[c.split()[0] for c in SCHEMA.split(", ")],
        )

    return marked_repeats(raw_text(docs), units, parse_of(width), "first", finish, SCHEMA)
