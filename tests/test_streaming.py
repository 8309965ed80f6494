"""Streams agree with batches."""

from pyspark.sql import functions as F

from depmine.errors import pairs_of
from depmine.streaming.monitor import IncrementalPairs, deduplicated, open_stream, sessions, windowed_error


def test_incremental_pairs(spark, small, tmp_path):
    events = spark.read.parquet(f"{small}/events.parquet").withColumn("k", F.when(F.col("user_id") % 5 == 0, None).otherwise(F.col("user_id") % 7))
    events.select("k", "event_type").repartition(3).write.parquet(str(tmp_path / "in" / "e.parquet"))
    up = IncrementalPairs(spark, ["k", "event_type"], str(tmp_path / "state"))
    files = spark.readStream.schema("k long, event_type string").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in" / "e.parquet"))
    up.run(files, str(tmp_path / "check"))
    assert up.pairs == pairs_of(events, ["k", "event_type"]) and up.rows == events.count()
    again, last = (up.pairs, up.rows), up.done
    part = spark.read.parquet(str(tmp_path / "in" / "e.parquet")).limit(0)
    up.update(part, last + 1)
    assert (up.pairs, up.rows) == again


def test_windows_run(spark, small, tmp_path):
    path = f"{small}/events.parquet"
    s = open_stream(spark, path)
    for i, q in enumerate((windowed_error(s, "ts", ["user_id"], "event_type", "1 day", "0 seconds"), sessions(s, "ts", "user_id", "30 minutes", "1 hour"), deduplicated(s, ["event_id"], "ts", "1 hour"))):
        run = q.writeStream.format("memory").queryName(f"q{i}").outputMode("append").trigger(availableNow=True).option("checkpointLocation", str(tmp_path / str(i))).start()
        run.awaitTermination()
        assert spark.table(f"q{i}").count() > 0
