"""Small helpers around DataFrames for the operators of this subpackage."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def documents(spark: SparkSession, sf_dir: str, table: str = "documents") -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def raw_text(docs: DataFrame, *more: str) -> DataFrame:
    """doc_id, the text as UTF-8 bytes (null: empty), and further columns by name."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("binary"), F.lit(b"")).alias("text"), *more)


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share; set here only where the session has none."""
    at = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not at:
        spark.sparkContext.setCheckpointDir("/tmp/checkpoints")
        at = spark.sparkContext.getCheckpointDir()
    return at.rstrip("/")


def written(df: DataFrame, name: str, keep: bool = False) -> DataFrame:
    """Cut lineage: write to the shared folder, read again."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def sampled(rows: DataFrame, bound: int, most_bytes: int, by: str | None = None) -> DataFrame:
    """At most ``bound`` rows, of ``most_bytes`` bytes of text in all, with different (doc_id, text): those of smallest hashes of both.

    rows: doc_id, text as bytes, and more.  ``by``: a column (not null, of few values) whose every value has these bounds for itself.
    Texts of over an eighth of ``most_bytes`` are left out, and so are texts without bytes.  Copies of a row count once, so a doc_id or
    a text that is repeated without end takes one place; nothing but the rows taken leaves the tasks that read them.
    """
    keys = [by] if by else []
    mark, size = F.xxhash64("doc_id", "text"), F.octet_length("text")
    fit = rows.where((size > 0) & (size <= most_bytes // 8))
    counts = fit.groupBy(*(F.col(k) for k in keys)).agg(F.count(F.lit(1)).alias("n")).collect()
    place = F.pmod(mark, F.lit(1 << 30))
    near = F.lit(False)
    for r in counts:
        if r["n"]:
            own = place < int((1 << 30) * min(1.0, 1.2 * bound / r["n"] + 20 / r["n"]))
            near = near | (((F.col(by) == r[by]) if by else F.lit(True)) & own)
    marked = fit.where(near).withColumn("sample_mark", mark)
    order = Window.partitionBy(*(keys or [F.lit(1)])).orderBy("sample_mark")
    few = marked.select(*keys, "sample_mark", size.alias("size")).distinct()
    chosen = few.select("sample_mark", F.row_number().over(order).alias("k"), F.sum("size").over(order.rowsBetween(Window.unboundedPreceding, Window.currentRow)).alias("upto")).where((F.col("k") <= bound) & (F.col("upto") <= most_bytes))
    return marked.join(F.broadcast(chosen.select("sample_mark")), "sample_mark", "left_semi").dropDuplicates(["sample_mark"]).drop("sample_mark")
