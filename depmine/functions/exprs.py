"""Column expressions that the plans share."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

BIG = "decimal(38,0)"


def pair_weight(n: Column) -> Column:
    """Ordered pairs of distinct rows in a group of n: exact beyond 64 bits."""
    return n.cast("decimal(19,0)") * (n.cast("decimal(19,0)") - F.lit(1).cast("decimal(19,0)"))


def pair_sum(n: Column) -> Column:
    return F.coalesce(F.sum(pair_weight(n).cast(BIG)), F.lit(0).cast(BIG)).cast(BIG)


def groupable(column: Column, kind: T.DataType) -> Column:
    """Maps cannot be grouped: their sorted entries can."""
    if isinstance(kind, T.MapType):
        return F.array_sort(F.map_entries(column))
    return column


def agree_mask(left: list[Column], right: list[Column]) -> Column:
    """Bit mask of the columns where two encoded rows agree; code 0 agrees with nothing."""
    out = F.lit(0).cast("long")
    for i, (a, b) in enumerate(zip(left, right, strict=True)):
        out = out + F.when((a == b) & (a != 0), F.lit(1 << i).cast("long")).otherwise(F.lit(0).cast("long"))
    return out


def mask_hits(mask: Column, inc: int, exc: int = 0) -> Column:
    """Whether a mask has all bits of inc and none of exc."""
    return (mask.bitwiseAND(F.lit(inc).cast("long")) == inc) & (mask.bitwiseAND(F.lit(exc).cast("long")) == 0)


def row_columns(df: DataFrame) -> list[Column]:
    return [groupable(df[f.name], f.dataType).alias(f.name) for f in df.schema.fields]
