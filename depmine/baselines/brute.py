"""Brute force: the pair counts of all sets of columns from one cube, then a declarative minimality filter."""

from __future__ import annotations

import time
from decimal import Decimal
from fractions import Fraction

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from depmine.api import Session
from depmine.functions.exprs import BIG, pair_sum, row_columns
from depmine.plans.encode import encode
from depmine.plans.paircount import PairCounts
from depmine.report import Report
from depmine.spec import Dependency, MineSpec


def cube_pairs(df: DataFrame, most_columns: int = 12, cube_rows: int = 1_000_000) -> DataFrame:
    """mask, pairs for every set of columns (bit i: column i), from raw values.

    A cube sends each distinct row 2**n times; beyond ``cube_rows`` rows the sets are counted over encoded rows, by pivots.
    """
    n = len(df.columns)
    if n > most_columns:
        raise ValueError(f"{n} columns: all sets are counted up to {most_columns} columns only")
    if n and df.count() > cube_rows:
        counts = PairCounts(enc := encode(df))
        found = counts.fill(range(1 << n))
        counts.release()
        enc.release()
        return df.sparkSession.createDataFrame([(m, Decimal(found[m])) for m in sorted(found)], "mask long, pairs decimal(38,0)")
    d = df.select(*row_columns(df)).toDF(*(f"v{i}" for i in range(n)))
    counted = d.groupBy(*d.columns).agg(F.count(F.lit(1)).alias("w"))
    out = counted.cube(*(F.col(c) for c in d.columns)).agg(F.grouping_id().alias("gid"), F.sum("w").alias("n"))
    mask = F.lit(0).cast("long")
    for i in range(n):
        mask = mask + F.when(F.col("gid").bitwiseAND(F.lit(1 << (n - 1 - i))) == 0, F.lit(1 << i)).otherwise(F.lit(0))
    return out.groupBy(mask.alias("mask")).agg(pair_sum(F.col("n")).alias("pairs"))


def _within(viol: Column, total: int, e: Fraction) -> Column:
    return viol * F.lit(e.denominator) <= F.lit(e.numerator * total).cast(BIG)


def candidate_errors(pairs: DataFrame, n: int, kinds: frozenset[str] = frozenset({"afd", "aucc"})) -> DataFrame:
    """kind, rhs (-1: none), lhs mask, viol of every candidate with a non-empty left-hand side."""
    p = pairs.where("mask != 0")
    parts = []
    if "aucc" in kinds:
        parts.append(p.select(F.lit("aucc").alias("kind"), F.lit(-1).alias("rhs"), F.col("mask").alias("lhs"), F.col("pairs").alias("viol")))
    if "afd" in kinds:
        wide = pairs.select(F.col("mask").alias("both"), F.col("pairs").alias("same"))
        for a in range(n):
            x = p.where(F.col("mask").bitwiseAND(F.lit(1 << a)) == 0).join(wide, F.col("both") == F.col("mask").bitwiseOR(F.lit(1 << a)))
            parts.append(x.select(F.lit("afd").alias("kind"), F.lit(a).alias("rhs"), F.col("mask").alias("lhs"), (F.col("pairs") - F.col("same")).cast(BIG).alias("viol")))
    out = parts[0]
    for x in parts[1:]:
        out = out.unionAll(x)
    return out


def minimal_frame(errors: DataFrame, total: int, e_afd: Fraction, e_aucc: Fraction, n: int) -> DataFrame:
    """Candidates within their threshold none of whose one-smaller generalizations is."""
    ok = errors.where(F.when(F.col("kind") == "aucc", _within(F.col("viol"), total, e_aucc)).otherwise(_within(F.col("viol"), total, e_afd)))
    smaller = F.explode(F.filter(F.array(*(F.when(F.col("lhs").bitwiseAND(F.lit(1 << i)) != 0, F.col("lhs") - F.lit(1 << i)) for i in range(n))), lambda m: m.isNotNull() & (m != 0)))
    below = ok.select("kind", "rhs", "lhs", smaller.alias("part"))
    hit = below.alias("b").join(ok.alias("o"), (F.col("b.kind") == F.col("o.kind")) & (F.col("b.rhs") == F.col("o.rhs")) & (F.col("b.part") == F.col("o.lhs"))).select("b.kind", "b.rhs", "b.lhs").distinct()
    return ok.join(hit, ["kind", "rhs", "lhs"], "left_anti")


def mine_brute(session: Session, df: DataFrame, spec: MineSpec, most_columns: int = 12) -> tuple[list[Dependency], Report]:
    began, n = time.time(), session.enc.n
    before = (session.counts.jobs, session.counts.requested, session.counts.hits)
    report = Report("brute force", session.enc.rows, n, float(spec.e_afd), float(spec.e_aucc))
    pairs = cube_pairs(df, most_columns)
    rows = minimal_frame(candidate_errors(pairs, n, spec.kinds), session.enc.total, spec.e_afd, spec.e_aucc, n).collect()
    deps = sorted(Dependency(r["kind"], r["rhs"], r["lhs"], int(r["viol"])) for r in rows)
    report.calculations = (1 << n) - 1
    session.finish(report, deps, began, before)
    return deps, report
