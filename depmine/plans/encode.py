"""Encoding: each column becomes a 64-bit code, 0 for values that occur once (but see ``uncoded``).

All columns are hashed in one projection.  One aggregation over (column, hash)
pairs, combined before its shuffle, counts all values of all columns at once;
what it keeps - the values that occur twice or more - gives the pairs of every
single column, the groups that samples are drawn from, and the codes that stay.
A column without repeated values needs no more than a literal 0 and one without
singletons no more than its hashes; the others look their hashes up among the
repeated ones, by broadcast where these were counted and found few.  Where they
are many a column keeps its hashes: no two of its singletons share one, so they
agree with nothing all the same, and no shuffle of the table is needed.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from depmine.functions.exprs import groupable, pair_sum
from depmine.plans.store import shuffles_dropped, stored


@dataclass
class EncodedTable:
    """``df``: row_id and c0..c(n-1); ``names``: the columns encoded; ``rows``: their number.

    ``groups``: i, code, n of every value of column i that occurs twice or more;
    ``single``: by column, the pairs, groups and rows of these; ``largest``: by column, the rows of its largest group.
    """

    df: DataFrame
    names: list[str]
    rows: int
    groups: DataFrame
    single: dict[int, tuple[int, int, int]]
    largest: dict[int, int]
    uncoded: int = 0  # columns whose singletons have a hash, not 0

    @property
    def n(self) -> int:
        return len(self.names)

    @property
    def total(self) -> int:
        """Ordered pairs of distinct rows."""
        return self.rows * self.rows - self.rows

    def columns(self, mask: int) -> list[str]:
        return [f"c{i}" for i in range(self.n) if mask >> i & 1]

    def release(self) -> None:
        self.df.unpersist()


def _numbered(values: DataFrame) -> DataFrame:
    """code: dense from 1, by partition offsets; values is read twice, so it has to be stable (a written table)."""
    counts = {r["p"]: r["n"] for r in values.groupBy(F.spark_partition_id().alias("p")).agg(F.count(F.lit(1)).alias("n")).collect()}
    offsets, at = {}, 1
    for p in sorted(counts):
        offsets[p], at = at, at + counts[p]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        n = offsets.get(TaskContext.get().partitionId(), 1)
        for batch in batches:
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(range(n, n + len(batch)), pa.int64())], names=[*batch.schema.names, "code"])
            n += len(batch)

    return values.mapInArrow(run, T.StructType([*values.schema.fields, T.StructField("code", T.LongType())]))


def _hash(column: Column, null_equal: bool) -> Column:
    """Never 0 but for nulls that equal nothing. Hashing treats NaN and -0.0 as grouping does."""
    h = F.xxhash64(column)
    h = F.when(h == 0, F.lit(1).cast("long")).otherwise(h)
    return h if null_equal else F.when(column.isNull(), F.lit(0).cast("long")).otherwise(h)


def encode(df: DataFrame, null_equal: bool = True, dense: bool = False, few_codes: int = 1_000_000) -> EncodedTable:
    """Encode all columns of df.

    The code of a repeated value is its hash, or a dense number with ``dense``.
    Equality is that of grouping: NaN equals NaN, -0.0 equals 0.0, and null
    equals null unless ``null_equal`` is false, when nulls get 0 as singletons
    do.  Up to ``few_codes`` repeated values (16 bytes each) are broadcast; a
    column of more keeps its hashes, but with ``dense``.  A table that needs no
    look-ups is read as it was written, not cached, from a million rows on.
    """
    names, n = df.columns, len(df.columns)
    clean = df.toDF(*(f"v{i}" for i in range(n)))
    hashed = clean.select(F.monotonically_increasing_id().alias("row_id"), *(_hash(groupable(clean[f.name], f.dataType), null_equal).alias(f"c{i}") for i, f in enumerate(clean.schema.fields)))
    base = stored(hashed, "hashed")
    each = base.select(F.explode(F.array(*(F.struct(F.lit(i).alias("i"), F.col(f"c{i}").alias("d")) for i in range(n)))).alias("x")).select("x.*") if n else base.select(F.lit(0).alias("i"), F.col("row_id").alias("d")).limit(0)
    with shuffles_dropped(df.sparkSession):
        groups = stored(each.where("d <> 0").groupBy("i", "d").agg(F.count(F.lit(1)).alias("n")).where("n > 1"), "groups")
    groups = stored(_numbered(groups), "groups") if dense else groups.withColumn("code", F.col("d"))
    single, largest = dict.fromkeys(range(n), (0, 0, 0)), dict.fromkeys(range(n), 0)
    for r in groups.groupBy("i").agg(pair_sum(F.col("n")).alias("pairs"), F.count(F.lit(1)).alias("groups"), F.sum("n").alias("rows"), F.max("n").alias("largest")).collect():
        single[r["i"]], largest[r["i"]] = (int(r["pairs"]), r["groups"], r["rows"]), r["largest"]
    rows, out, codes, joined, uncoded = base.count(), base, [], 0, 0
    for i, (_, count, kept) in single.items():
        c = F.col(f"c{i}")
        if not kept:
            codes.append(F.lit(0).cast("long"))
        elif (kept == rows or count > few_codes) and not dense:
            codes.append(c)
            uncoded |= (kept < rows) << i
        else:
            words = groups.where(F.col("i") == i).select(F.col("d").alias(f"d{i}"), F.col("code").alias(f"e{i}"))
            out = out.join(F.broadcast(words) if count <= few_codes else words, c == F.col(f"d{i}"), "left").drop(f"d{i}")
            codes.append(F.coalesce(F.col(f"e{i}"), F.lit(0).cast("long")))
            joined += 1
            if joined % 10 == 0:  # keep the plans of wide tables small
                out = stored(out, "encoding")
    table = out.select("row_id", *(x.alias(f"c{i}") for i, x in enumerate(codes)))
    table = table.persist() if joined or rows < 1_000_000 else table
    return EncodedTable(table, list(names), rows, groups.select("i", "code", "n"), single, largest, uncoded)
