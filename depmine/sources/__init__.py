"""Reading and writing relations."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def load(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None) -> DataFrame:
    """A Parquet table, with only the columns asked for."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def load_any(spark: SparkSession, path: str, fmt: str, schema: str | None = None, **options) -> DataFrame:
    """CSV, JSON, ORC or Parquet; without a schema CSV and JSON are inferred, which reads them twice."""
    reader = spark.read.format(fmt).options(**options)
    if fmt == "csv":
        reader = reader.option("header", options.get("header", "true"))
        reader = reader.schema(schema) if schema else reader.option("inferSchema", "true")
    elif schema:
        reader = reader.schema(schema)
    return reader.load(path)


def from_sql(spark: SparkSession, text: str) -> DataFrame:
    return spark.sql(text)


def row_sample(df: DataFrame, keys: list[str], percent: int) -> DataFrame:
    """The rows whose keys hash below a percentage: the same rows every time, and nested for growing percentages."""
    return df.where(F.pmod(F.xxhash64(*keys), F.lit(100)) < percent)


def col_prefix(df: DataFrame, m: int) -> DataFrame:
    return df.select(*df.columns[:m])


def write(df: DataFrame, path: str, fmt: str = "parquet", partition_by: list[str] | None = None, mode: str = "overwrite") -> None:
    w = df.write.format(fmt).mode(mode)
    if fmt == "csv":
        w = w.option("header", "true")
    (w.partitionBy(*partition_by) if partition_by else w).save(path)
