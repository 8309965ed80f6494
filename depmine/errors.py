"""Error measures of single candidates, and what violates them.

The error is the share of ordered pairs of distinct rows that violate a
candidate: of a unique column combination X, pairs equal on X; of X -> A, pairs
equal on X and different on A.  Without pairs of rows every error is 0.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from depmine.functions.exprs import BIG, pair_sum
from depmine.plans.paircount import pair_count_frame


def total_pairs(df: DataFrame) -> int:
    n = df.count()
    return n * n - n


def aucc_frame(df: DataFrame, cols: list[str]) -> DataFrame:
    """One row viol, total, error for X."""
    n = df.groupBy(*cols).agg(F.count(F.lit(1)).alias("n")) if cols else df.agg(F.count(F.lit(1)).alias("n"))
    return _ratio(n.agg(pair_sum(F.col("n")).alias("viol"), F.coalesce(F.sum("n"), F.lit(0)).alias("rows")))


def afd_frame(df: DataFrame, lhs: list[str], rhs: str | list[str]) -> DataFrame:
    """One row viol, total, error for X -> A (or X -> several columns): one shuffle of the rows, both terms."""
    right = [rhs] if isinstance(rhs, str) else list(rhs)
    lhs = list(lhs)
    fine = df.groupBy(*lhs, *(c for c in right if c not in lhs)).agg(F.count(F.lit(1)).alias("n"))
    inner = [F.sum("n").alias("n"), pair_sum(F.col("n")).alias("same")]
    coarse = fine.groupBy(*lhs).agg(*inner) if lhs else fine.agg(*inner)
    return _ratio(coarse.agg((pair_sum(F.col("n")) - F.coalesce(F.sum("same"), F.lit(0).cast(BIG))).alias("viol"), F.coalesce(F.sum("n"), F.lit(0)).alias("rows")))


def _ratio(one: DataFrame) -> DataFrame:
    total = (F.col("rows").cast("decimal(19,0)") * (F.col("rows").cast("decimal(19,0)") - 1)).cast(BIG)
    error = F.when(total > 0, F.col("viol").cast("double") / total.cast("double")).otherwise(F.lit(0.0))
    return one.select(F.col("viol").cast(BIG).alias("viol"), total.alias("total"), error.alias("error"))


def aucc_error(df: DataFrame, cols: list[str]) -> float:
    return aucc_frame(df, cols).first()["error"]


def afd_error(df: DataFrame, lhs: list[str], rhs: str) -> float:
    return afd_frame(df, lhs, rhs).first()["error"]


def afd_error_composite(df: DataFrame, lhs: list[str], rhs: list[str]) -> float:
    """Error of X -> A1 A2...: pairs equal on X that differ in some of the right-hand columns."""
    return afd_frame(df, lhs, rhs).first()["error"]


def composite_may_hold(single_errors: list[float], e_max: float) -> bool:
    """X -> A1 A2... has at least the error of each X -> Ai, so one that fails rules it out."""
    return all(e <= e_max for e in single_errors)


def violating_groups(df: DataFrame, lhs: list[str], rhs: str) -> DataFrame:
    """lhs, rows, values: groups with more than one right-hand value, and ``pairs`` that each violates with."""
    fine = df.groupBy(*lhs, rhs).agg(F.count(F.lit(1)).alias("n"))
    return fine.groupBy(*lhs).agg(F.sum("n").alias("rows"), F.count(F.lit(1)).alias("values"), (F.sum(F.col("n")) * F.sum(F.col("n")) - F.sum(F.col("n") * F.col("n"))).alias("pairs")).where("values > 1")


def violations(df: DataFrame, lhs: list[str], rhs: str) -> DataFrame:
    """Rows of df that take part in a violating pair."""
    groups = violating_groups(df, lhs, rhs).select(*(F.col(c).alias(f"g_{c}") for c in lhs))
    same = F.lit(True)
    for c in lhs:
        same = same & F.col(c).eqNullSafe(F.col(f"g_{c}"))
    return df.join(groups, same, "left_semi")


def violating_pairs(df: DataFrame, lhs: list[str], rhs: str, key: str, limit: int = 1000) -> DataFrame:
    """Up to ``limit`` pairs of keys of rows that agree on lhs and differ on rhs: a report, not a full list."""
    rows = violations(df, lhs, rhs)
    a, b = rows.alias("a"), rows.alias("b")
    same = F.col(f"a.{key}") < F.col(f"b.{key}")
    for c in lhs:
        same = same & F.col(f"a.{c}").eqNullSafe(F.col(f"b.{c}"))
    return a.join(b, same & ~F.col(f"a.{rhs}").eqNullSafe(F.col(f"b.{rhs}"))).select(F.col(f"a.{key}").alias("key_a"), F.col(f"b.{key}").alias("key_b")).orderBy("key_a", "key_b").limit(limit)


def suggest_repairs(df: DataFrame, lhs: list[str], rhs: str) -> DataFrame:
    """lhs, majority value of rhs, its support and the group's rows, for groups with several values; ties take the least value."""
    fine = df.groupBy(*lhs, rhs).agg(F.count(F.lit(1)).alias("n"))
    top = fine.groupBy(*lhs).agg(F.max("n").alias("support"), F.sum("n").alias("rows"), F.count(F.lit(1)).alias("values")).where("values > 1")
    f, t = fine.alias("f"), top.alias("t")
    same = F.col("f.n") == F.col("t.support")
    for c in lhs:
        same = same & F.col(f"f.{c}").eqNullSafe(F.col(f"t.{c}"))
    return f.join(t, same).groupBy(*(F.col(f"t.{c}").alias(c) for c in lhs), F.col("t.support").alias("support"), F.col("t.rows").alias("rows")).agg(F.min(F.col(f"f.{rhs}")).alias("suggested"))


def minority_rows(df: DataFrame, lhs: list[str], rhs: str) -> DataFrame:
    """Rows whose right-hand value is not their group's suggested one, with the suggestion."""
    r = suggest_repairs(df, lhs, rhs).alias("r")
    d = df.alias("d")
    same = ~F.col(f"d.{rhs}").eqNullSafe(F.col("r.suggested"))
    for c in lhs:
        same = same & F.col(f"d.{c}").eqNullSafe(F.col(f"r.{c}"))
    return d.join(r, same).select("d.*", F.col("r.suggested").alias("suggested"))


def pairs_of(df: DataFrame, cols: list[str]) -> int:
    return int(pair_count_frame(df, cols).first()["pairs"])
