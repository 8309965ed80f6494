"""Python functions for result-sized frames: readable masks, their subsets, a demonstration aggregate."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from depmine.attrset import bits


def mask_names(columns: list[str]):
    """Column expression builder: mask -> comma-joined names."""

    @F.pandas_udf("string")
    def named(masks: pd.Series) -> pd.Series:
        return masks.map(lambda m: ",".join(columns[i] for i in bits(int(m))))

    return named


@F.pandas_udf(T.LongType())
def agreeing_pairs(values: pd.Series) -> int:
    """Ordered pairs of equal values of one group: for small groups; the native form aggregates twice."""
    n = values.value_counts(dropna=False)
    return int((n * (n - 1)).sum())


@F.udtf(returnType=T.StructType([T.StructField("part", T.LongType())]))
class Subsets:
    """All proper non-empty subsets of a mask of at most 16 attributes."""

    def eval(self, mask: int) -> Iterator[tuple[int]]:
        if mask is None:
            return
        if int(mask).bit_count() > 16:
            raise ValueError("subsets are listed for at most 16 attributes")
        part = (mask - 1) & mask
        while part:
            yield (part,)
            part = (part - 1) & mask


def subsets(spark: SparkSession, mask: int) -> DataFrame:
    return Subsets(F.lit(mask))
