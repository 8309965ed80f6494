"""How a result compares with the truth."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def _keyed(df: DataFrame) -> DataFrame:
    return df.select("kind", F.array_join("lhs", ",").alias("lhs"), F.coalesce("rhs", F.lit("")).alias("rhs"))


def compare(found: DataFrame, truth: DataFrame) -> DataFrame:
    """One row: n_found, n_true, n_right, precision, recall."""
    f, t = _keyed(found).withColumn("f", F.lit(1)), _keyed(truth).withColumn("t", F.lit(1))
    both = f.join(t, ["kind", "lhs", "rhs"], "full_outer")
    n = both.agg(F.count("f").alias("n_found"), F.count("t").alias("n_true"), F.count(F.when(F.col("f").isNotNull() & F.col("t").isNotNull(), 1)).alias("n_right"))
    return n.select("*", (F.col("n_right") / F.nullif(F.col("n_found"), F.lit(0))).alias("precision"), (F.col("n_right") / F.nullif(F.col("n_true"), F.lit(0))).alias("recall"))
