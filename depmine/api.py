"""Mining, ranking and keys: the entry points."""

from __future__ import annotations

import time
from fractions import Fraction

from pyspark.sql import DataFrame, SparkSession

from depmine.attrset import names
from depmine.plans.agree import SampleCache
from depmine.plans.encode import EncodedTable, encode
from depmine.plans.paircount import PairCounts
from depmine.plans.partition import PartitionCache
from depmine.report import Report
from depmine.search.scheduler import run_spaces
from depmine.search.space import Space
from depmine.spec import RESULT_SCHEMA, Dependency, MineSpec, fraction, holds

__all__ = ["Dependency", "MineSpec", "Session", "find_keys", "fraction", "mine", "result_frame"]


class Session:
    """One encoded relation with its counts, samples and partitions, shared by any number of runs."""

    def __init__(self, df: DataFrame, null_equal: bool = True, cache_sets: int = 32):
        began = time.time()
        self.spark: SparkSession = df.sparkSession
        self.enc: EncodedTable = encode(df, null_equal)
        self.counts = PairCounts(self.enc)
        self.partitions = PartitionCache(self.enc, self.counts, cache_sets)
        self.encode_seconds = time.time() - began

    def forget(self) -> None:
        """Drop counts of sets beyond single attributes, roll-ups and cached partitions, so that the next run counts alone."""
        self.partitions.release()
        self.counts.release()
        self.counts = PairCounts(self.enc)
        self.partitions = PartitionCache(self.enc, self.counts, self.partitions.limit)

    def spaces(self, spec: MineSpec) -> list[Space]:
        n, all_ = self.enc.n, (1 << self.enc.n) - 1
        out = []
        if "aucc" in spec.kinds and n:
            out.append(Space.fresh("aucc", -1, all_))
        if "afd" in spec.kinds:
            out += [Space.fresh("afd", a, all_ & ~(1 << a)) for a in range(n)]
        if spec.allow_empty_lhs:
            for s in out:
                if holds(s.viol(0, self.counts.memo), self.enc.total, spec.threshold(s.kind)):
                    s.minima.insert(0)
                    s.seeds = []
        return out

    def mine(self, spec: MineSpec) -> tuple[list[Dependency], Report]:
        """All minimal dependencies, by separate-and-conquer search."""
        began = time.time()
        report = Report("separate-and-conquer", self.enc.rows, self.enc.n, float(spec.e_afd), float(spec.e_aucc), spec.sample_size)
        spaces = self.spaces(spec)
        before = (self.counts.jobs, self.counts.requested, self.counts.hits)
        sampling = spec.sample_size and self.enc.total and self.enc.n <= 62 and self.enc.rows >= spec.sample_from
        samples = SampleCache(self.enc, self.counts, spec.sample_size, spec.seed) if sampling else None
        run_spaces(spaces, spec, self.counts, samples, report, began)
        if any(s.truncated for s in spaces):
            report.complete = False
        found = [(s, m) for s in spaces for m in s.minima.keys()]
        pairs = self.counts.fill({x for s, m in found for x in s.masks(m)})
        deps = sorted(Dependency(s.kind, s.rhs, m, s.viol(m, pairs)) for s, m in found)
        self.finish(report, deps, began, before)
        return deps, report

    def finish(self, report: Report, deps: list[Dependency], began: float, before: tuple[int, int, int]) -> None:
        report.n_deps = len(deps)
        report.n_aucc = sum(d.kind == "aucc" for d in deps)
        report.n_afd = len(deps) - report.n_aucc
        report.spark_jobs, report.pairs_requested, report.memo_hits = (a - b for a, b in zip((self.counts.jobs, self.counts.requested, self.counts.hits), before, strict=True))
        report.seconds = time.time() - began
        report.phases = {"encode": self.encode_seconds, **report.phases}
        report.cached_bytes = sum(x.memSize() + x.diskSize() for x in self.spark.sparkContext._jsc.sc().getRDDStorageInfo())

    def frame(self, deps: list[Dependency]) -> DataFrame:
        return result_frame(self.spark, self.enc.names, self.enc.total, deps)

    def close(self) -> None:
        self.partitions.release()
        self.counts.release()
        self.enc.release()


def result_frame(spark: SparkSession, columns: list[str], total: int, deps: list[Dependency]) -> DataFrame:
    """Rows of RESULT_SCHEMA, ordered by kind, right-hand side, size and names."""
    rows = []
    for d in deps:
        error = d.viol / total if total else 0.0
        rows.append((d.kind, names(d.lhs, columns), columns[d.rhs] if d.rhs >= 0 else None, d.lhs.bit_count(), d.viol, error))
    rows.sort(key=lambda r: (r[0], r[2] or "", r[3], r[1]))
    from decimal import Decimal

    return spark.createDataFrame([(*r[:4], Decimal(r[4]), r[5]) for r in rows], RESULT_SCHEMA)


def mine(df: DataFrame, e_max: float | str | Fraction = "0.01", **spec) -> DataFrame:
    """All minimal approximate dependencies and unique column combinations of df.

    Eager: the search decides from counts, so jobs run before this returns; the
    result is an ordinary DataFrame.  Options are those of ``MineSpec``.
    """
    s = MineSpec.of(e_max, **spec)
    session = Session(df, s.null_equal, s.cache_sets)
    try:
        return session.frame(session.mine(s)[0])
    finally:
        session.close()


def mine_sql(spark: SparkSession, view: str, result_view: str, e_max: float | str = "0.01", **spec) -> DataFrame:
    """Mine a table or view by name and register the result as a view."""
    out = mine(spark.table(view), e_max, **spec)
    out.createOrReplaceTempView(result_view)
    return out


def find_keys(df: DataFrame, e_max: float | str | Fraction = "0") -> DataFrame:
    """Minimal unique column combinations: candidate keys (approximate ones for e_max over 0)."""
    return mine(df, e_max, kinds={"aucc"})


