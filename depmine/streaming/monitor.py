"""Watching a dependency on a stream: exact pair counts kept up batch by batch, and errors by window."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from depmine.functions.exprs import BIG, pair_sum, pair_weight


def open_stream(spark: SparkSession, path: str, files_per_trigger: int = 1) -> DataFrame:
    """A file stream with the schema of what is there."""
    schema = spark.read.parquet(path).schema
    folder, _, name = path.rpartition("/")
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).option("pathGlobFilter", name).parquet(folder)


def _timed(stream: DataFrame, time: str, late: str) -> DataFrame:
    """Under a watermark, which needs a timestamp with time zone."""
    return stream.withColumn(time, F.col(time).cast("timestamp")).withWatermark(time, late)


def windowed_error(stream: DataFrame, time: str, lhs: list[str], rhs: str, width: str, late: str, slide: str | None = None) -> DataFrame:
    """window_start, rows, viol, total of lhs -> rhs in each time window: chained aggregations under one watermark."""
    w = F.window(time, width, slide) if slide else F.window(time, width)
    fine = _timed(stream, time, late).groupBy(w.alias("w"), *lhs, rhs).agg(F.count(F.lit(1)).alias("n"))
    coarse = fine.groupBy("w", *lhs).agg(F.sum("n").alias("n"), F.sum(F.col("n") * F.col("n")).alias("same"))
    out = coarse.groupBy("w").agg(F.sum("n").alias("rows"), F.sum(F.col("n") * F.col("n") - F.col("same")).alias("viol"))
    return out.select(F.col("w.start").alias("window_start"), "rows", "viol", (F.col("rows") * F.col("rows") - F.col("rows")).alias("total"))


def sessions(stream: DataFrame, time: str, key: str, gap: str, late: str) -> DataFrame:
    """key, start, rows of sessions: spells of one key without a longer pause."""
    return _timed(stream, time, late).groupBy(F.session_window(time, gap).alias("s"), key).agg(F.count(F.lit(1)).alias("rows")).select(key, F.col("s.start").alias("start"), "rows")


def deduplicated(stream: DataFrame, keys: list[str], time: str, late: str) -> DataFrame:
    """One row for each key within the watermark."""
    return _timed(stream, time, late).dropDuplicatesWithinWatermark(keys)


class IncrementalPairs:
    """pairs(X) of all rows seen so far.

    State is one count for each group, as Parquet in ``path``, written anew for
    each batch (a group of c rows that gets d more adds (c+d)(c+d-1) - c(c-1)).
    A batch that is run again starts from the state before it.
    """

    def __init__(self, spark: SparkSession, cols: list[str], path: str):
        self.spark, self.cols, self.path = spark, cols, path
        self.done: int | None = None
        self.pairs = self.rows = 0
        self._before = (0, 0)

    def _state(self, batch: int) -> str:
        return f"{self.path}/batch={batch}"

    def update(self, rows: DataFrame, batch: int) -> None:
        """Take one micro-batch (for foreachBatch)."""
        if self.done == batch:
            self.pairs, self.rows = self._before
            self.done = batch - 1 if batch else None
        new = rows.groupBy(*self.cols).agg(F.count(F.lit(1)).alias("d"))
        if self.done is None:
            merged = new.withColumn("c", F.lit(0).cast("long"))
        else:
            old = self.spark.read.parquet(self._state(self.done)).select(*(F.col(c).alias(f"o_{c}") for c in self.cols), F.col("n").alias("c"))
            same = F.lit(True)
            for c in self.cols:
                same = same & F.col(c).eqNullSafe(F.col(f"o_{c}"))
            merged = new.join(old, same, "full_outer").select(*(F.when(F.col("d").isNull(), F.col(f"o_{c}")).otherwise(F.col(c)).alias(c) for c in self.cols), F.coalesce("d", F.lit(0)).alias("d"), F.coalesce("c", F.lit(0)).alias("c"))
        merged.withColumn("n", F.col("c") + F.col("d")).write.mode("overwrite").parquet(self._state(batch))
        now = self.spark.read.parquet(self._state(batch))
        added = now.agg((pair_sum(F.col("n")) - F.coalesce(F.sum(pair_weight(F.col("c")).cast(BIG)), F.lit(0).cast(BIG))).alias("p"), F.coalesce(F.sum("d"), F.lit(0)).alias("r")).first()
        self._before = (self.pairs, self.rows)
        self.pairs, self.rows, self.done = self.pairs + int(added["p"]), self.rows + int(added["r"]), batch

    def run(self, stream: DataFrame, checkpoint: str) -> None:
        """Consume what is there."""
        q = stream.writeStream.foreachBatch(lambda df, i: self.update(df, i)).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
        q.awaitTermination()
