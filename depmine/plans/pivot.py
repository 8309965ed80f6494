"""Pair counts of many sets from one shuffle: rows are dealt by the code of one column that all sets have.

Rows that agree on a set agree on this column, the *pivot*, so each task counts
its rows' groups for every set by itself and gives one number for each.  A task
walks the sets as a trie: a node's groups are those of its parent, split by one
column more, and rows alone in a group go no deeper.  Rows that the columns
still to come do not tell apart become one row with a weight.  Columns of few
values travel packed into common words.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from depmine.attrset import bits
from depmine.functions.exprs import BIG
from depmine.plans.encode import EncodedTable
from depmine.plans.store import shuffles_dropped


def modulus(codes: np.ndarray, most: int) -> int | None:
    """The least of a few tried numbers, ``most`` at most, that leaves all codes different remainders."""
    d = len(codes)
    for m in range(d, d * d + 2) if d <= 64 else range(d * d // 4, d * d // 2, d // 2):
        if m > most:
            return None
        if len(np.unique(codes % m)) == d:
            return m
    return None


class Trie:
    """Sets as paths of columns; ``at``: the place of the set that ends here, -1 where none does."""

    __slots__ = ("at", "below")

    def __init__(self) -> None:
        self.at, self.below = -1, {}

    def add(self, path: Iterable[int], at: int) -> None:
        node = self
        for c in path:
            node = node.below.setdefault(c, Trie())
        node.at = at

    def columns(self) -> set[int]:
        return set(self.below).union(*(t.columns() for t in self.below.values()))


def _runs(key: np.ndarray, weight: np.ndarray | None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts, lengths and weights of the runs of a sorted key."""
    starts = np.flatnonzero(np.concatenate(([True], key[1:] != key[:-1])))
    lengths = np.diff(np.append(starts, len(key)))
    return starts, lengths, lengths if weight is None else np.add.reduceat(weight, starts)


def count_sets(trie: Trie, columns: dict[int, np.ndarray], order: list[int], out: np.ndarray) -> None:
    """Add to ``out`` the pairs of each set of the trie among these rows; codes are from 0 and small, 0 agrees with nothing."""
    card = {c: int(v.max()) + 1 for c, v in columns.items()}

    def refine(rows: np.ndarray, group: np.ndarray, weight: np.ndarray | None, c: int, node: Trie) -> None:
        code = columns[c][rows]
        whole = code != 0
        if not whole.all():
            rows, group, code, weight = rows[whole], group[whole], code[whole], weight if weight is None else weight[whole]
        if not len(rows):
            return
        key = group * card[c] + code
        if not node.below and weight is None:
            key.sort()
            _, _, n = _runs(key, None)
            out[node.at] += int((n * (n - 1)).sum())
            return
        by = np.argsort(key)
        weight = weight if weight is None else weight[by]
        _, lengths, n = _runs(key[by], weight)
        if node.at >= 0:
            out[node.at] += int((n * (n - 1)).sum())
        if node.below:
            many = n > 1
            live = np.repeat(many, lengths)
            if live.any():
                walk(node, rows[by][live], np.repeat(np.arange(int(many.sum())), lengths[many]), weight if weight is None else weight[live])

    def walk(node: Trie, rows: np.ndarray, group: np.ndarray, weight: np.ndarray | None, top: bool = False) -> None:
        for c in order:
            if c in node.below:
                if top:
                    left = [x for x in order[order.index(c) :] if x in used]
                    rows, group, weight = _merged(rows, group, weight, [columns[x] for x in left], [card[x] for x in left])
                refine(rows, group, weight, c, node.below[c])

    used = trie.columns()
    pivot = order[0]
    root = trie.below[pivot]
    code = columns[pivot]
    rows = np.flatnonzero(code)
    if not len(rows):
        return
    rows = rows[np.argsort(code[rows])]
    _, n, _ = _runs(code[rows], None)
    if root.at >= 0:
        out[root.at] += int((n * (n - 1)).sum())
    live = np.repeat(n > 1, n)
    if live.any():
        walk(root, rows[live], np.repeat(np.arange(int((n > 1).sum())), n[n > 1]), None, top=True)


def _merged(rows: np.ndarray, group: np.ndarray, weight: np.ndarray | None, codes: list[np.ndarray], cards: list[int]) -> tuple[np.ndarray, np.ndarray, np.ndarray | None]:
    """Rows alike in group and codes as one with their weight, where that at least halves them."""
    mixed = group.astype(np.uint64)
    for c in codes:
        mixed = (mixed ^ (mixed >> np.uint64(29))) * np.uint64(0x9E3779B97F4A7C15) + c[rows].astype(np.uint64)
    mixed.sort()
    if 2 * (1 + int((mixed[1:] != mixed[:-1]).sum())) > len(rows):  # only a guess of what it saves
        return rows, group, weight
    at = group
    for c, card in zip(codes, cards, strict=True):
        at = np.unique(at * card + c[rows], return_inverse=True)[1]
    _, first = np.unique(at, return_index=True)
    total = np.bincount(at) if weight is None else np.bincount(at, weights=weight).astype(np.int64)
    return rows[first], group[first], total


def packing(enc: EncodedTable, most_values: int = 4096) -> dict[int, int]:
    """By column of few values the number that leaves all of them different remainders: found on their codes, so exact."""
    few = [i for i, (_, groups, _) in enc.single.items() if 0 < groups <= most_values]
    found: dict[int, list[int]] = {i: [] for i in few}
    if few:
        for r in enc.groups.where(F.col("i").isin(few)).select("i", "code").collect():
            found[r["i"]].append(r["code"])
    sizes = {i: modulus(np.array(codes, dtype=np.int64), 1 << 24) for i, codes in found.items()}
    return {i: m for i, m in sizes.items() if m}


def pivot_pairs(enc: EncodedTable, pivot: int, masks: list[int], order: list[int], packed: dict[int, int], task_rows: int = 200_000) -> dict[int, int]:
    """pairs of sets that all contain the pivot; ``order``: columns, those that split most first."""
    used = 0
    for m in masks:
        used |= m
    order = [pivot, *(c for c in order if used >> c & 1 and c != pivot)]
    # words: a column alone, or several of few values with the factors that hold them
    words: list[list[tuple[int, int, int]]] = [[(c, 0, 0)] for c in order if c not in packed or c == pivot]
    room, factor = 0, 1
    for c in order:
        if c in packed and c != pivot:
            if not room or factor * (packed[c] + 1) >= 1 << 62:
                words.append([])
                room, factor = 1, 1
            words[-1].append((c, factor, packed[c]))
            factor *= packed[c] + 1

    def word(parts: list[tuple[int, int, int]]) -> Column:
        if not parts[0][1]:
            return F.col(f"c{parts[0][0]}")
        out = F.lit(0).cast("long")
        for c, f, m in parts:
            code = F.col(f"c{c}")
            out = out + F.when(code == 0, F.lit(0).cast("long")).otherwise(F.pmod(code, F.lit(m).cast("long")) + 1) * F.lit(f).cast("long")
        return out

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        got = [b for b in batches if len(b)]
        out = np.zeros(len(masks), np.int64)
        if got:
            columns: dict[int, np.ndarray] = {}
            for k, parts in enumerate(words):
                values = np.concatenate([b.column(k).to_numpy(zero_copy_only=False) for b in got])
                if not parts[0][1]:
                    seen, at = np.unique(values, return_inverse=True)
                    columns[parts[0][0]] = at + 1 if 0 not in seen else np.where(values == 0, 0, at + 1)
                else:
                    for c, f, m in parts:
                        columns[c] = values // f % (m + 1)
            del got
            trie = Trie()
            for j, m in enumerate(masks):
                trie.add((c for c in order if m >> c & 1), j)
            count_sets(trie, columns, order, out)
        some = np.flatnonzero(out)
        yield pa.RecordBatch.from_arrays([pa.array(some, pa.int64()), pa.array(out[some], pa.int64())], names=["j", "pairs"])

    tasks = max(1, -(-enc.rows // task_rows))
    dealt = enc.df.where(F.col(f"c{pivot}") != 0).select(*(word(p).alias(f"w{k}") for k, p in enumerate(words))).repartition(tasks, "w0")
    found = dealt.mapInArrow(run, "j long, pairs long").groupBy("j").agg(F.sum(F.col("pairs").cast(BIG)).alias("pairs"))
    with shuffles_dropped(enc.df.sparkSession):
        return dict.fromkeys(masks, 0) | {masks[r["j"]]: int(r["pairs"]) for r in found.collect()}
