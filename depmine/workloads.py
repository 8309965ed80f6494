"""The experiments: efficiency, scaling by rows and columns, memory, sample size, accuracy of estimates and of the all-pairs method."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession

from depmine.api import Session
from depmine.baselines.census import mine_census
from depmine.baselines.levelwise import mine_levelwise
from depmine.baselines.random_walk import mine_random_walk
from depmine.bounds import bound_focused
from depmine.compare import compare
from depmine.plans.agree import focused_samples
from depmine.report import Report
from depmine.sources import row_sample
from depmine.sources.views import relation, wide_orders
from depmine.spec import MineSpec

METHODS = {
    "separate-and-conquer": lambda s, spec: s.mine(spec),
    "separate-and-conquer serial": lambda s, spec: s.mine(MineSpec(**(vars(spec) | {"parallel": False}))),
    "level-wise": mine_levelwise,
    "random walk": mine_random_walk,
    "all-pairs exact": mine_census,
    "all-pairs naive": lambda s, spec: mine_census(s, spec, "naive"),
}


def efficiency(spark: SparkSession, sf_dir: str, tables: list[str], thresholds: tuple[str, ...] = ("0.01", "0.05"), methods: tuple[str, ...] = ("separate-and-conquer", "level-wise", "random walk"), time_limit: float | None = 600) -> list[Report]:
    """Every method on every table and threshold, each from an empty memo."""
    out = []
    for t in tables:
        session = Session(relation(spark, sf_dir, t))
        for e in thresholds:
            for m in methods:
                session.forget()
                _, r = METHODS[m](session, MineSpec.of(e, time_limit=time_limit))
                r.algorithm = f"{m} {t}"
                out.append(r)
        session.close()
    return out


def rows(spark: SparkSession, sf_dir: str, table: str, keys: list[str], shares: tuple[int, ...] = (10, 25, 50, 100), **spec) -> list[Report]:
    """Row scaling: the same relation with growing shares of its rows."""
    out = []
    for p in shares:
        session = Session(row_sample(relation(spark, sf_dir, table), keys, p))
        out.append(session.mine(MineSpec.of(**spec))[1])
        session.close()
    return out


def cols(spark: SparkSession, sf_dir: str, table: str, widths: range, method: str = "separate-and-conquer", **spec) -> list[Report]:
    """Column scaling: prefixes of a relation's columns; the phases of each report are the run-time breakdown."""
    df = wide_orders(spark, sf_dir) if table == "wide_orders" else relation(spark, sf_dir, table)
    out = []
    for m in widths:
        session = Session(df.select(*df.columns[:m]))
        out.append(METHODS[method](session, MineSpec.of(**spec))[1])
        session.close()
    return out


def memory(spark: SparkSession, sf_dir: str, table: str, limits: tuple[int, ...] = (0, 4, 16, 64), **spec) -> list[Report]:
    """Cached partitions against time: retrieval through a partition cache of so many sets, and the bytes held."""
    out = []
    for n in limits:
        session = Session(relation(spark, sf_dir, table), cache_sets=n)
        if n:
            for i in range(session.enc.n):
                for j in range(i):
                    if len(session.partitions.trie) - session.enc.n < n:
                        session.partitions.retrieve(1 << i | 1 << j)
        _, r = session.mine(MineSpec.of(**spec))
        r.algorithm = f"cache {n}"
        out.append(r)
        session.close()
    return out


def sample_sizes(spark: SparkSession, sf_dir: str, table: str, sizes: tuple[int, ...] = (0, 10, 100, 1000, 10_000), e_max: str = "0.01", **spec) -> list[Report]:
    """Exact calculations and time against the initial sample size, from an empty memo each."""
    session, out = Session(relation(spark, sf_dir, table)), []
    for k in sizes:
        session.forget()
        out.append(session.mine(MineSpec.of(e_max, **({"sample_size": k, "sample_from": 0} | spec)))[1])
    session.close()
    return out


def estimator_study(session: Session, focus: int, mask: int, rhs: int, draws: int, seeds: int, eps: float) -> dict[str, float]:
    """Mean and spread of estimates over seeds, share within eps of the truth, and the bound for it."""
    counts = session.counts.fill([focus, mask, mask | 1 << rhs if rhs >= 0 else mask])
    total = session.enc.total
    truth = (counts[mask] - (counts[mask | 1 << rhs] if rhs >= 0 else 0)) / total
    found = []
    for seed in range(seeds):
        s = focused_samples(session.enc, {focus: draws}, seed)[focus]
        s.population = counts[focus]
        found.append(s.estimate_pairs(mask, rhs) / total)
    e = np.array(found)
    return {"truth": truth, "mean": float(e.mean()), "std": float(e.std()), "within": float((np.abs(e - truth) <= eps).mean()), "bound": bound_focused(draws, truth, eps, counts[focus] / total)}


def naive_accuracy(session: Session, e_max: str) -> DataFrame:
    """Precision and recall of the naive all-pairs method against the truth."""
    spec = MineSpec.of(e_max)
    return compare(session.frame(mine_census(session, spec, "naive")[0]), session.frame(session.mine(spec)[0]))


def speed_ups(reports: list[Report], ours: str = "separate-and-conquer") -> dict[str, float]:
    """For each table and threshold, the best other method's time over ours."""
    by: dict[tuple, dict[str, float]] = {}
    for r in reports:
        method, _, table = r.algorithm.rpartition(" ")
        by.setdefault((table, r.e_afd), {})[method] = r.seconds
    return {f"{t} {e}": min(v for m, v in x.items() if m != ours) / x[ours] for (t, e), x in by.items() if ours in x and len(x) > 1}
