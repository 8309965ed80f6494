"""Ranking of dependencies X -> A by how far they are from chance.

With K pairs equal on X, m on A and o on both, of T pairs in all, o would be
hypergeometric for independent columns: h is its distance from the mean in
standard deviations, c = o / K the share of pairs equal on X that are equal on
A.  score = c * sign(h) * ln|h|; it is null where h is 0 or undefined.  For
0 < |h| < 1 the logarithm is negative and turns the sign, by definition.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from depmine.api import Session
from depmine.attrset import names
from depmine.spec import Dependency

SCHEMA = T.StructType(
    [
        T.StructField("lhs", T.ArrayType(T.StringType()), False),
        T.StructField("rhs", T.StringType(), False),
        T.StructField("error", T.DoubleType(), False),
        T.StructField("h", T.DoubleType(), True),
        T.StructField("c", T.DoubleType(), True),
        T.StructField("score", T.DoubleType(), True),
    ]
)


def deviation(k: int, m: int, o: int, total: int) -> float | None:
    """h of o observed where m draws of total hit k: None where the variance is 0."""
    if total < 2:
        return None
    p = k / total
    variance = m * p * (1 - p) * (total - m) / (total - 1)
    return (o - m * p) / math.sqrt(variance) if variance > 0 else None


def score(h: float | None, c: float | None) -> float | None:
    if h is None or c is None or h == 0:
        return None
    return c * math.copysign(1.0, h) * math.log(abs(h))


def rank(session: Session, deps: list[Dependency]) -> DataFrame:
    """lhs, rhs, error, h, c, score of the dependencies with a right-hand side."""
    afds = [d for d in deps if d.kind == "afd"]
    pairs = session.counts.fill({x for d in afds for x in (d.lhs, 1 << d.rhs, d.lhs | 1 << d.rhs)})
    total, cols, rows = session.enc.total, session.enc.names, []
    for d in afds:
        k, m, o = pairs[d.lhs], pairs[1 << d.rhs], pairs[d.lhs | 1 << d.rhs]
        h, c = deviation(k, m, o, total), o / k if k else None
        rows.append((names(d.lhs, cols), cols[d.rhs], (k - o) / total if total else 0.0, h, c, score(h, c)))
    return session.spark.createDataFrame(rows, SCHEMA)


def top_k(ranked: DataFrame, n: int) -> DataFrame:
    return ranked.orderBy(F.col("score").desc_nulls_last(), F.concat_ws(",", "lhs"), "rhs").limit(n)


def correlated_sets(ranked: DataFrame, least: float) -> DataFrame:
    """Dependencies that a cardinality estimator should know: score at least ``least``."""
    return ranked.where(F.col("score") >= least)


def prune_features(ranked: DataFrame, columns: list[str], least: float = 0.99) -> list[str]:
    """Columns that no other kept column gives away: drops A where a single column B -> A has c of at least ``least``; the earlier of two equivalent columns stays."""
    gone: set[str] = set()
    rows = ranked.where((F.size("lhs") == 1) & (F.col("c") >= least)).select(F.col("lhs")[0].alias("b"), "rhs").collect()
    known = {(r["b"], r["rhs"]) for r in rows}
    for a in reversed(columns):
        if any((b, a) in known and b not in gone and b != a for b in columns if not ((a, b) in known and columns.index(a) < columns.index(b))):
            gone.add(a)
    return [c for c in columns if c not in gone]
