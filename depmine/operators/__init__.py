"""Relational operators that users of the methods need and Spark does not have under one name."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def interval_join(points: DataFrame, time: str, spans: DataFrame, start: str, end: str, bucket_seconds: int) -> DataFrame:
    """Points with the spans [start, end) that hold them: spans enter each bucket they touch, so that the join is by equality."""
    cell = lambda c: F.floor(F.unix_micros(c.cast("timestamp")) / F.lit(bucket_seconds * 1_000_000))
    s = spans.withColumn("__cell", F.explode(F.sequence(cell(F.col(start)), cell(F.col(end)))))
    p = points.withColumn("__cell", cell(F.col(time)))
    return p.join(s, "__cell").where((F.col(time) >= F.col(start)) & (F.col(time) < F.col(end))).drop("__cell")


def as_of_join(left: DataFrame, right: DataFrame, by: list[str], time: str, right_time: str, values: list[str]) -> DataFrame:
    """Each left row with the last right values at or before its time: one union and one ordered window for each key."""
    from pyspark.sql import Window

    tagged_l = left.select(*left.columns, F.lit(1).alias("__side"), F.col(time).alias("__t"), *(F.lit(None).cast(right.schema[v].dataType).alias(f"__{v}") for v in values))
    tagged_r = right.select(*(F.col(c) if c in by else F.lit(None).cast(left.schema[c].dataType).alias(c) for c in left.columns), F.lit(0).alias("__side"), F.col(right_time).alias("__t"), *(F.col(v).alias(f"__{v}") for v in values))
    w = Window.partitionBy(*by).orderBy("__t", "__side").rowsBetween(Window.unboundedPreceding, 0)
    filled = tagged_l.unionByName(tagged_r).select("*", *(F.last(f"__{v}", ignorenulls=True).over(w).alias(f"asof_{v}") for v in values))
    return filled.where("__side = 1").select(*left.columns, *(f"asof_{v}" for v in values))


def top_per_group(df: DataFrame, group: list[str], order: list, k: int) -> DataFrame:
    from pyspark.sql import Window

    return df.withColumn("__r", F.row_number().over(Window.partitionBy(*group).orderBy(*order))).where(F.col("__r") <= k).drop("__r")


def running_sum(df: DataFrame, by: list[str], order: list, value: str, name: str) -> DataFrame:
    """Within groups: a window partition holds one group, never the whole table."""
    from pyspark.sql import Window

    return df.withColumn(name, F.sum(value).over(Window.partitionBy(*by).orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)))
