"""pairs(S): ordered pairs of distinct rows that agree on all columns of S.

This one function answers every error: a set X is violated by pairs(X), X -> A
by pairs(X) - pairs(X + A).  A batch of sets is answered by as few jobs as its
size allows: sets with a column whose groups are small enough for a task share
one shuffle by it (``pivot``); others whose columns have few combinations share
one table of counts (roll-up), from which grouping sets give each; the rest share
one aggregation of (set, group) keys, from the rows that have no singleton code
in the set's columns.
"""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from depmine.attrset import bits
from depmine.functions.exprs import pair_sum
from depmine.plans.encode import EncodedTable
from depmine.plans.pivot import packing, pivot_pairs


def pair_count_frame(df: DataFrame, cols: list[str]) -> DataFrame:
    """One row ``pairs`` for raw columns, no encoding: one aggregation combined before its shuffle."""
    groups = df.groupBy(*cols).agg(F.count(F.lit(1)).alias("n")) if cols else df.agg(F.count(F.lit(1)).alias("n"))
    return groups.agg(pair_sum(F.col("n")).alias("pairs"))


class PairCounts:
    """Memo of pairs by attribute set, filled in batches.

    ``rollup_share``: a table of counts is used where it has at most that share
    of the rows.  ``per_job``: sets in one union; ``per_expand``: grouping sets
    in one job.  Relations of fewer than ``few_rows`` rows have no roll-ups and
    no pivots: a job takes longer there than what it would save.  A pivot's
    groups have at most ``pivot_rows`` rows.  Up to ``whole_columns`` columns a
    search has all sets with its pivot counted at once: the shuffle is the same.
    """

    def __init__(self, enc: EncodedTable, rollup_share: float = 0.1, per_job: int = 24, per_expand: int = 48, few_rows: int = 250_000, pivot_rows: int = 200_000, whole_columns: int = 12):
        self.enc, self.share, self.per_job, self.per_expand = enc, rollup_share, per_job, per_expand
        self.pivot_rows, self.whole_columns = pivot_rows, whole_columns
        self.few = enc.rows < few_rows
        self.memo: dict[int, int] = {0: enc.total}
        self.distinct: dict[int, int] = {}
        self.kept: dict[int, int] = {}  # rows without singleton code, by single attribute
        self.jobs = self.requested = self.hits = 0
        self._rollups: list[tuple[int, DataFrame, int]] = []
        self._partitions: list[tuple[int, DataFrame, int]] = []
        self._packed: dict[int, int] | None = None
        self._single()
        self._splitting = sorted(range(enc.n), key=lambda i: (-self.distinct[1 << i], i))  # columns of most groups first

    def _single(self) -> None:
        """Pairs, groups and repeated rows of every single attribute: the encoding has counted them."""
        for i, (pairs, groups, rows) in self.enc.single.items():
            m = 1 << i
            self.memo[m], self.distinct[m], self.kept[m] = pairs, groups + self.enc.rows - rows, rows

    def groups_at_most(self, mask: int) -> int:
        """A bound on the number of combinations of the set's codes (singletons count as one)."""
        out = 1
        for i in bits(mask):
            out *= self.distinct[1 << i] - (0 if self.enc.uncoded >> i & 1 else self.enc.rows - self.kept[1 << i]) + 1
            if out >= self.enc.rows:
                return self.enc.rows
        return out

    def get(self, mask: int) -> int:
        return self.fill([mask])[mask]

    def fill(self, masks: Iterable[int]) -> dict[int, int]:
        """pairs of all given sets."""
        wanted = set(masks)
        self.requested += len(wanted)
        new = sorted((m for m in wanted if m not in self.memo), key=lambda m: (m.bit_count(), m))
        self.hits += len(wanted) - len(new)
        # a set that contains one without agreeing pairs has none
        none = [m for m, n in self.memo.items() if not n]
        zero = [m for m in new if any(z & ~m == 0 for z in none)]
        self.memo |= dict.fromkeys(zero, 0)
        new = [m for m in new if m not in self.memo]
        small = [m for m in new if self._pivot_of(m) is None and self._rollup_of(m) is not None]
        while small:
            union, table = self._rollup_of(small[0])
            own = [m for m in small if m & ~union == 0]
            for a in range(0, len(own), self.per_expand):
                self._expand(table, own[a : a + self.per_expand])
            small = [m for m in small if m & ~union]
        rest = [m for m in new if m not in self.memo]
        if not self.few:
            self._by_pivot(rest)
            rest = [m for m in rest if m not in self.memo]
        size = self.ahead if self.few else self.per_job
        for a in range(0, len(rest), size):
            self._union(rest[a : a + size])
        return {m: self.memo[m] for m in wanted}

    @property
    def ahead(self) -> int:
        """Sets that one job may count on a small relation."""
        return 2 * self.per_job

    def fill_ahead(self, masks: Iterable[int]) -> None:
        """Fill, and on a small relation let the job count the sets that a search is likely to ask for next: those with one column more."""
        wanted = sorted({m for m in masks if m not in self.memo})
        if not self.few and self.enc.n <= self.whole_columns:
            asked = {self._pivot_of(m) for m in wanted} - {None}
            wanted = sorted({*wanted, *(m for m in range(1, 1 << self.enc.n) if m not in self.memo and self._pivot_of(m) in asked)})
        if self.few and wanted:
            ring = wanted
            known = set(wanted)
            while ring and len(known) < self.ahead:
                ring = sorted({m | 1 << b for m in ring for b in range(self.enc.n)} - known - set(self.memo))
                known.update(ring[: self.ahead - len(known)])
            wanted = sorted(known)
        self.fill(wanted)

    def _rollup_of(self, mask: int) -> tuple[int, DataFrame] | None:
        for union, table, _ in self._rollups:
            if mask & ~union == 0:
                return union, table
        # grow the set by the columns of fewest values while the counts stay few
        limit = self.enc.rows * self.share
        if self.few or self.groups_at_most(mask) > limit or mask.bit_count() >= 60:
            return None
        union = mask
        for m in sorted(self.distinct, key=self.distinct.get):
            if self.groups_at_most(union | m) <= limit and (union | m).bit_count() < 60:
                union |= m
        cols = self.enc.columns(union)
        table = self.enc.df.groupBy(*cols).agg(F.count(F.lit(1)).alias("w")).persist()
        self._rollups.append((union, table, table.count()))
        self.jobs += 1
        return union, table

    def _expand(self, table: DataFrame, masks: list[int]) -> None:
        """Grouping sets over counted combinations; groups with a singleton code are single rows and drop out."""
        used = 0
        for m in masks:
            used |= m
        cols = self.enc.columns(used)
        order = [i for i in bits(used)]
        grouped = table.groupingSets([[F.col(c) for c in self.enc.columns(m)] for m in masks], *(F.col(c) for c in cols)).agg(F.grouping_id().alias("gid"), F.sum("w").alias("n"))
        whole = F.lit(True)
        for c in cols:
            whole = whole & (F.coalesce(F.col(c), F.lit(1)) != 0)
        by_gid = {sum(1 << (len(order) - 1 - j) for j, i in enumerate(order) if not m >> i & 1): m for m in masks}
        found = {by_gid[r["gid"]]: int(r["pairs"]) for r in grouped.where(whole).groupBy("gid").agg(pair_sum(F.col("n")).alias("pairs")).collect()}
        self.memo |= {m: found.get(m, 0) for m in masks}
        self.jobs += 1

    def _pivot_of(self, mask: int) -> int | None:
        """The set's column of most groups among those that deal the rows evenly."""
        return next((i for i in self._splitting if mask >> i & 1 and self.enc.largest[i] <= self.pivot_rows), None)

    def _by_pivot(self, masks: list[int]) -> None:
        """One shuffle for all sets of a pivot; sets without one stay uncounted."""
        of: dict[int, list[int]] = {}
        for m in masks:
            if (p := self._pivot_of(m)) is not None:
                of.setdefault(p, []).append(m)
        if of and self._packed is None:
            self._packed = packing(self.enc)
        for p, own in of.items():
            self.memo |= pivot_pairs(self.enc, p, own, self._splitting, self._packed)
            self.jobs += 1

    def _base(self, mask: int) -> DataFrame:
        """The smallest stripped partition that answers the set, else all rows."""
        fit = [(rows, df) for m, df, rows in self._partitions if m & ~mask == 0]
        return min(fit, key=lambda x: x[0])[1] if fit else self.enc.df

    def offer_partition(self, mask: int, df: DataFrame, rows: int) -> None:
        self._partitions.append((mask, df, rows))

    def withdraw_partition(self, mask: int) -> None:
        self._partitions = [p for p in self._partitions if p[0] != mask]

    def _union(self, masks: list[int]) -> None:
        """One aggregation for all sets: each gives a group key for the rows that have no singleton in its columns."""
        by_base: dict[int, tuple[DataFrame, list[int]]] = {}
        for j, m in enumerate(masks):
            base = self._base(m)
            by_base.setdefault(id(base), (base, []))[1].append(j)
        parts, width = None, 8 if self.few else 3  # sets of one scan: more of them make its code too long
        for base, own in by_base.values():
            for at in range(0, len(own), width):
                keys = []
                for j in own[at : at + width]:
                    cols = [F.col(c) for c in self.enc.columns(masks[j])]
                    single = F.lit(False)
                    for c in cols:
                        single = single | (c == 0)
                    # 128 bits name a group; the two hashes start apart
                    keys.append(F.struct(F.when(~single, F.lit(j)).alias("m"), F.xxhash64(*cols).alias("a"), F.xxhash64(F.lit(1), *cols).alias("b")))
                one = base.select(F.inline(F.array(*keys))).where("m is not null")
                parts = one if parts is None else parts.unionAll(one)
        found = parts.groupBy("m", "a", "b").agg(F.count(F.lit(1)).alias("n")).where("n > 1").groupBy("m").agg(pair_sum(F.col("n")).alias("pairs"))
        self.memo |= dict.fromkeys(masks, 0) | {masks[r["m"]]: int(r["pairs"]) for r in found.collect()}
        self.jobs += 1

    def release(self) -> None:
        for _, table, _ in self._rollups:
            table.unpersist()
        self._rollups = []
