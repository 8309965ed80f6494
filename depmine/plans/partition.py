"""Stripped partitions: the rows whose group on X has two rows or more.

No list of row ids is built: a stripped partition is the encoded rows that stay,
with their codes, so a further column refines it by grouping.  Partitions that
shrink their parent enough are kept in a trie; a coin decides on admission of
intermediate ones, and half of them go when the cache is over its limit.
"""

from __future__ import annotations

import random
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from depmine.functions.exprs import pair_sum
from depmine.plans.encode import EncodedTable
from depmine.plans.paircount import PairCounts
from depmine.settrie import SetTrie


@dataclass
class StrippedTable:
    mask: int
    df: DataFrame  # row_id and all codes
    columns: list[str]

    def groups(self) -> DataFrame:
        """The codes of X and n of each group."""
        return self.df.groupBy(*self.columns).agg(F.count(F.lit(1)).alias("n"))


def _refined(rows: DataFrame, cols: list[str]) -> DataFrame:
    for c in cols:
        rows = rows.where(F.col(c) != 0)
    groups = rows.groupBy(*cols).agg(F.count(F.lit(1)).alias("n")).where("n > 1").select(*(F.col(c).alias(f"g{c}") for c in cols))
    same = F.lit(True)
    for c in cols:
        same = same & (F.col(c) == F.col(f"g{c}"))
    return rows.join(groups, same, "left_semi")


def strip(enc: EncodedTable, mask: int) -> StrippedTable:
    """Rows of groups on the set with two rows or more (of the empty set: all rows, if there are two)."""
    cols = enc.columns(mask)
    if not cols:
        return StrippedTable(0, enc.df if enc.rows > 1 else enc.df.limit(0), [])
    if mask.bit_count() == 1 and not mask & enc.uncoded:
        return StrippedTable(mask, enc.df.where(F.col(cols[0]) != 0), cols)
    return StrippedTable(mask, _refined(enc.df, cols), cols)


def intersect(part: StrippedTable, enc: EncodedTable, mask: int) -> StrippedTable:
    """The partition of both sets together, from the rows of one of them."""
    both = part.mask | mask
    return StrippedTable(both, _refined(part.df, enc.columns(both)), enc.columns(both))


def partition_stats(part: StrippedTable) -> DataFrame:
    """rows, clusters, pairs."""
    return part.groups().where("n > 1").agg(F.coalesce(F.sum("n"), F.lit(0)).alias("rows"), F.count(F.lit(1)).alias("clusters"), pair_sum(F.col("n")).alias("pairs"))


def afd_viol_from_partition(part: StrippedTable, enc: EncodedTable, rhs: int) -> int:
    """Violating pairs of X -> A from the partition of X: pairs in groups less those that agree on A."""
    c = f"c{rhs}"
    fine = part.df.groupBy(*part.columns, c).agg(F.count(F.lit(1)).alias("n"))
    coarse = fine.groupBy(*part.columns).agg(F.sum("n").alias("n"), pair_sum(F.when(F.col(c) != 0, F.col("n")).otherwise(F.lit(1))).alias("same"))
    return int(coarse.agg((pair_sum(F.col("n")) - F.coalesce(F.sum("same"), F.lit(0))).cast("decimal(38,0)").alias("v")).first()["v"])


@dataclass
class RetrievalPlan:
    """Partitions to start from and to intersect with, in order."""

    base: int
    steps: list[int]


class PartitionCache:
    """Stripped partitions by attribute set; single attributes are always at hand.

    ``limit``: partitions kept besides singles; ``share``: a partition is kept
    only where it has at most that share of its base's rows.
    """

    def __init__(self, enc: EncodedTable, counts: PairCounts, limit: int = 32, share: float = 0.5, seed: int = 1):
        self.enc, self.counts, self.limit, self.share = enc, counts, limit, share
        self.coin = random.Random(seed)
        self.trie = SetTrie()
        for i in range(enc.n):
            self.trie.insert(1 << i, (strip(enc, 1 << i), counts.kept.get(1 << i, 0)))
        self.turns = 0

    def plan(self, mask: int) -> RetrievalPlan:
        """Smallest cached subset first; then whatever brings most new attributes; intersected from few rows to many."""
        fit = {m: rows for m, (_, rows) in self.trie.subsets_of(mask)}
        base = min(fit, key=lambda m: (fit[m], -m.bit_count(), m))
        left, chosen = mask & ~base, []
        while left:
            best = min((m for m in fit if m & left), key=lambda m: (-(m & left).bit_count(), fit[m], m))
            chosen.append(best)
            left &= ~best
        return RetrievalPlan(base, sorted(chosen, key=lambda m: fit[m]))

    def retrieve(self, mask: int) -> StrippedTable:
        """The partition of a set, by its plan; intermediate ones are kept when the coin says so."""
        known = self.trie.get(mask)
        if known is not None:
            return known[0]
        plan = self.plan(mask)
        part, rows = self.trie.get(plan.base)
        for step in plan.steps:
            part = intersect(part, self.enc, step)
            if self.coin.random() < 0.5:
                rows = self.admit(part, rows)
        return part

    def admit(self, part: StrippedTable, base_rows: int) -> int:
        """Persist a partition where it is small enough; its rows."""
        held = part.df.persist()
        rows = held.count()
        if rows > self.share * max(base_rows, 1):
            held.unpersist()
            return rows
        part.df = held
        self.trie.insert(part.mask, (part, rows))
        self.counts.offer_partition(part.mask, held, rows)
        if len(self.trie) - self.enc.n > self.limit:
            self.halve()
        return rows

    def halve(self) -> None:
        """Every second kept partition goes, the largest first; singles stay."""
        kept = sorted(((rows, m) for m, (_, rows) in self.trie.items() if m.bit_count() > 1), reverse=True)
        for _, m in kept[: (len(kept) + 1) // 2]:
            self.trie.get(m)[0].df.unpersist()
            self.trie.remove(m)
            self.counts.withdraw_partition(m)

    def release(self) -> None:
        for m, (part, _) in list(self.trie.items()):
            if m.bit_count() > 1:
                part.df.unpersist()
        self.trie = SetTrie()


