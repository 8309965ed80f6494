"""Samples of agree sets and error estimates from them.

An agree set is the set of columns on which two rows agree.  A sample is drawn
from the ordered pairs of distinct rows that agree on its *focus* (all pairs,
for the empty focus): groups by weight n * (n - 1), then two different rows.
All of it is one Spark job for all foci together, on the executors: a group's
expected draws decide, with a hash of its key, how many it gets, so few groups
are chosen, whatever their number, and these are broadcast; of a chosen group
the rows with the smallest hashes stay, as many as its draws need, so no group
is ranked or gathered, however large it is.  Where the population is no larger
than the sample, the same job gives all of its pairs.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from depmine.attrset import bits
from depmine.functions.exprs import agree_mask
from depmine.plans.encode import EncodedTable
from depmine.plans.paircount import PairCounts
from depmine.settrie import SetTrie


@dataclass
class AgreeSample:
    """masks and counts of the agree sets; draws in all; population: pairs that agree on the focus."""

    focus: int
    masks: np.ndarray
    counts: np.ndarray
    draws: int
    population: int
    exhaustive: bool = False

    def count(self, inc: int, exc: int = 0) -> int:
        """Draws whose agree set has all of inc and none of exc."""
        return int(self.counts[((self.masks & inc) == inc) & ((self.masks & exc) == 0)].sum())

    @property
    def ratio(self) -> float:
        """Draws for each pair of the population."""
        return self.draws / self.population if self.population else float("inf")

    def estimate_pairs(self, mask: int, rhs: int = -1) -> float:
        """Estimated violating pairs of a candidate that contains the focus; rhs -1: of the set itself."""
        if not self.draws:
            return 0.0
        return self.count(mask, 0 if rhs < 0 else 1 << rhs) / self.draws * self.population

    def frame_count(self, spark, inc: int, exc: int = 0) -> DataFrame:
        """The same count as a DataFrame over (mask, cnt)."""
        from depmine.functions.exprs import mask_hits

        rows = [(int(m), int(c)) for m, c in zip(self.masks, self.counts, strict=True)]
        df = spark.createDataFrame(rows, "mask long, cnt long")
        return df.agg(F.coalesce(F.sum(F.when(mask_hits(F.col("mask"), inc, exc), F.col("cnt"))), F.lit(0)).alias("hits"))


def _from_rows(focus: int, rows: list, population: int, exhaustive: bool) -> AgreeSample:
    masks = np.array([r["mask"] for r in rows], dtype=np.int64)
    counts = np.array([r["cnt"] for r in rows], dtype=np.int64)
    return AgreeSample(focus, masks, counts, int(counts.sum()), population, exhaustive)


def exhaustive_sample(enc: EncodedTable, focus: int, population: int) -> AgreeSample:
    """All pairs that agree on the focus: for small populations; the sample is then the truth."""
    cols = enc.columns(focus)
    rows = enc.df
    for c in cols:
        rows = rows.where(F.col(c) != 0)
    a, b = rows.alias("a"), rows.alias("b")
    same = F.col("a.row_id") < F.col("b.row_id")
    for c in cols:
        same = same & (F.col(f"a.{c}") == F.col(f"b.{c}"))
    mask = agree_mask([F.col(f"a.c{i}") for i in range(enc.n)], [F.col(f"b.c{i}") for i in range(enc.n)])
    found = a.join(b, same).select(mask.alias("mask")).groupBy("mask").agg((F.count(F.lit(1)) * 2).alias("cnt")).collect()
    return _from_rows(focus, found, population, True)


def _share(seed: int, salt: str, *columns) -> Column:
    """A number in [0, 1) that the columns decide."""
    return F.pmod(F.xxhash64(F.lit(f"{salt}{seed}"), *columns), F.lit(1 << 53)) / float(1 << 53)


def _key(enc: EncodedTable, focus: int) -> Column:
    """Names a row's group; null for rows that agree with none."""
    cols = [F.col(c) for c in enc.columns(focus)]
    if len(cols) == 1:
        return F.when(cols[0] != 0, cols[0])
    whole = F.lit(True)
    for c in cols:
        whole = whole & (c != 0)
    return F.when(whole, F.xxhash64(*cols)) if cols else F.lit(1).cast("long")


def _sizes(enc: EncodedTable, foci: list[int]) -> DataFrame:
    """focus, key, n of the groups of two rows and more: those of single attributes were counted by the encoding."""
    spark = enc.df.sparkSession
    parts = [spark.createDataFrame([(0, 1, enc.rows)], "focus long, key long, n long")] if 0 in foci else []
    ones = [f.bit_length() - 1 for f in foci if f.bit_count() == 1]
    if ones:
        parts.append(enc.groups.where(F.col("i").isin(ones)).select(F.call_function("shiftleft", F.lit(1).cast("long"), F.col("i")).alias("focus"), F.col("code").alias("key"), "n"))
    many = [F.struct(F.lit(f).cast("long").alias("focus"), _key(enc, f).alias("key")) for f in foci if f.bit_count() > 1]
    if many:
        each = enc.df.select(F.explode(F.array(*many)).alias("x")).where("x.key is not null")
        parts.append(each.groupBy("x.focus", "x.key").agg(F.count(F.lit(1)).alias("n")).where("n > 1"))
    out = parts[0]
    for p in parts[1:]:
        out = out.unionAll(p)
    return out


def focused_samples(enc: EncodedTable, wanted: dict[int, int], seed: int, population: dict[int, int] | None = None, whole: frozenset[int] = frozenset()) -> dict[int, AgreeSample]:
    """Samples by focus -> number of draws; ``population``: pairs that agree on each focus, counted here where not given; ``whole``: foci whose pairs are all taken.

    Expected draws are raised by four standard deviations and what is over at the end is left out at random, so a sample
    has the draws wanted but in rare cases.  Two draws of one group may share a row.
    """
    foci = sorted(wanted)
    sizes = _sizes(enc, foci)
    weight = F.col("n").cast("double") * (F.col("n") - 1)
    if population is None:
        population = dict.fromkeys(foci, 0) | {r["focus"]: int(r["w"]) for r in sizes.groupBy("focus").agg(F.sum(weight).alias("w")).collect()}
    foci = [f for f in foci if population[f]]
    out = {f: AgreeSample(f, np.zeros(0, np.int64), np.zeros(0, np.int64), 0, population[f], f in whole) for f in wanted}
    if not foci:
        return out
    goal = enc.df.sparkSession.createDataFrame([(f, (wanted[f] + 4 * wanted[f] ** 0.5 + 8) / population[f], f in whole) for f in foci], "focus long, rate double, whole boolean")
    expected = F.col("rate") * weight
    draws = F.floor(expected) + F.when(_share(seed, "group", "focus", "key") < expected - F.floor(expected), 1).otherwise(0)
    chosen = sizes.join(F.broadcast(goal), "focus").select("focus", "key", "n", F.when(F.col("whole"), F.lit(-1)).otherwise(draws).cast("long").alias("draws")).where("draws <> 0")
    needed = 2 * F.col("draws") + 3 * F.sqrt(2.0 * F.col("draws")) + 4
    chosen = chosen.select("focus", "key", "draws", F.when(F.col("draws") < 0, F.lit(1.0)).otherwise(needed / F.col("n")).alias("share"))
    u = _share(seed, "row", "focus", "row_id")
    keys = F.explode(F.array(*(F.struct(F.lit(f).cast("long").alias("focus"), _key(enc, f).alias("key")) for f in foci)))
    each = enc.df.select("row_id", keys.alias("x")).where("x.key is not null").select("row_id", "x.*")
    picked = each.join(F.broadcast(chosen), ["focus", "key"]).where(u < F.col("share")).select("row_id", "focus", "key", "draws", u.alias("u"))
    # about ten rows for a draw at most; beyond a bound they meet their codes by a shuffle
    picked = F.broadcast(picked) if sum(wanted[f] for f in foci) <= 200_000 else picked
    rows = enc.df.select("row_id", F.array(*(f"c{i}" for i in range(enc.n))).alias("codes")).join(picked, "row_id")
    held = rows.groupBy("focus", "key").agg(F.max("draws").alias("draws"), F.sort_array(F.collect_list(F.struct("u", "row_id", "codes"))).alias("rows")).withColumn("m", F.size("rows")).where("m > 1")

    def one(p: Column) -> Column:
        a = F.pmod(F.xxhash64(F.lit(seed), F.lit(2), "focus", "key", p), F.col("m")).cast("int")
        return F.struct(a.alias("a"), F.pmod(a + 1 + F.pmod(F.xxhash64(F.lit(seed), F.lit(3), "focus", "key", p), F.col("m") - 1), F.col("m")).cast("int").alias("b"), F.lit(1).alias("times"))

    every = F.flatten(F.transform(F.sequence(F.lit(0), F.col("m") - 2), lambda a: F.transform(F.sequence(a + 1, F.col("m") - 1), lambda b: F.struct(a.alias("a"), b.alias("b"), F.lit(2).alias("times")))))
    pairs = held.select("focus", "rows", F.explode(F.when(F.col("draws") < 0, every).otherwise(F.transform(F.sequence(F.lit(1).cast("long"), F.greatest("draws", F.lit(1).cast("long"))), one))).alias("p"))
    sides = pairs.select("focus", "p.times", F.get("rows", F.col("p.a"))["codes"].alias("x"), F.get("rows", F.col("p.b"))["codes"].alias("y"))
    mask = agree_mask([F.get("x", F.lit(i)) for i in range(enc.n)], [F.get("y", F.lit(i)) for i in range(enc.n)])
    found: dict[int, dict[int, int]] = {f: {} for f in foci}
    for r in sides.select("focus", mask.alias("mask"), "times").collect():  # no more than the draws
        found[r["focus"]][r["mask"]] = found[r["focus"]].get(r["mask"], 0) + r["times"]
    for f in foci:
        s = _from_rows(f, [{"mask": m, "cnt": c} for m, c in sorted(found[f].items())], population[f], f in whole)
        if s.draws > wanted[f] and f not in whole:
            counts = np.random.default_rng([seed, f % (1 << 32), f >> 32]).multivariate_hypergeometric(s.counts, wanted[f])
            s = AgreeSample(f, s.masks[counts > 0], counts[counts > 0], wanted[f], population[f])
        out[f] = s
    return out


@dataclass
class SampleCache:
    """Samples by focus; the best for a candidate has most draws for each pair of its population."""

    enc: EncodedTable
    counts: PairCounts
    size: int
    seed: int = 1
    trie: SetTrie = field(default_factory=SetTrie)
    drawn: int = 0
    exhaustive: int = 0

    def draw(self, foci: dict[int, int]) -> None:
        """Samples for focus -> draws, where no better one is there: exhaustive where the population is as small."""
        population = self.counts.fill(foci)
        open_ = {f: k for f, k in foci.items() if (old := self.trie.get(f)) is None or not (old.exhaustive or old.draws >= k)}
        whole = frozenset(f for f, k in open_.items() if f and population[f] <= max(k, 2))
        if open_:
            for f, s in focused_samples(self.enc, open_, self.seed + self.drawn, population, whole).items():
                self.trie.insert(f, s)
            self.drawn += len(open_) - len(whole)
            self.exhaustive += len(whole)

    def best(self, mask: int) -> AgreeSample | None:
        fit = [s for _, s in self.trie.subsets_of(mask)]
        return max(fit, key=lambda s: (s.exhaustive, s.ratio, s.focus)) if fit else None

    def halve(self) -> None:
        """Half of the samples of two columns or more go, those of least ratio first."""
        kept = sorted((s.ratio, m) for m, s in self.trie.items() if m.bit_count() > 1)
        for _, m in kept[: (len(kept) + 1) // 2]:
            self.trie.remove(m)


def agree_census(enc: EncodedTable, most_rows: int = 20_000, counts: PairCounts | None = None) -> DataFrame:
    """mask, cnt of all ordered pairs of distinct rows.

    Up to ``most_rows`` rows every pair is compared.  Beyond, where its columns have fewer sets than there are rows to
    compare each row with, the pair counts of all sets that any pair agrees on give the same, in time linear in the rows.
    """
    if enc.rows > most_rows and 1 << enc.n <= enc.rows // 2:
        own = counts or PairCounts(enc)
        exact = _inverted(own)
        if counts is None:
            own.release()
        return enc.df.sparkSession.createDataFrame(exact, "mask long, cnt long")
    a, b = enc.df.alias("a"), enc.df.alias("b")
    mask = agree_mask([F.col(f"a.c{i}") for i in range(enc.n)], [F.col(f"b.c{i}") for i in range(enc.n)])
    return a.join(b, F.col("a.row_id") < F.col("b.row_id")).select(mask.alias("mask")).groupBy("mask").agg((F.count(F.lit(1)) * 2).alias("cnt"))


def _inverted(counts: PairCounts) -> list[tuple[int, int]]:
    """Pairs whose agree set is exactly a set: pairs(S) less those that agree on more.

    Sets are counted by size; one is left out only where a subset of it has no pairs, as it has none then.
    """
    n, exact, level = counts.enc.n, {0: counts.enc.total}, [1 << i for i in range(counts.enc.n)]
    while level:
        pairs = counts.fill(level)
        exact |= {m: pairs[m] for m in level if pairs[m]}
        grown = {m | 1 << b for m in level if pairs[m] for b in range(m.bit_length(), n)}
        level = sorted(m for m in grown if all(m & ~(1 << b) in exact for b in bits(m)))
    for b in range(n):
        for m in exact:
            if not m >> b & 1:
                exact[m] -= exact.get(m | 1 << b, 0)
    return sorted((m, c) for m, c in exact.items() if c)
