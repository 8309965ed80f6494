"""Joined relations with planted dependencies, and the running example."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from depmine.sources import load

#: Running example, fixed values: first_name, last_name, gender, zip, town.
PEOPLE = [
    ("Alex", "Smith", "m", "55302", "Brighton"),
    ("John", "Kramer", "m", "55301", "Brighton"),
    ("Lindsay", "Miller", "f", "55301", "Rapid Falls"),
    ("Alex", "Smith", "m", "55302", "Brighton"),
    ("Alex", "Miller", "f", "55301", "Brighton"),
]
PEOPLE_SCHEMA = "first_name string, last_name string, gender string, zip string, town string"


def people(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(PEOPLE, PEOPLE_SCHEMA)


def cust_geo(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers with their nation and region."""
    c = load(spark, sf_dir, "customer", ["c_custkey", "c_nationkey", "c_mktsegment"])
    n = load(spark, sf_dir, "nation")
    r = load(spark, sf_dir, "region")
    return c.join(n, c.c_nationkey == n.n_nationkey).join(r, n.n_regionkey == r.r_regionkey).select("c_custkey", "c_nationkey", "c_mktsegment", "n_name", "n_regionkey", "r_name")


def cust_geo_dirty(spark: SparkSession, sf_dir: str) -> DataFrame:
    """cust_geo with a wrong region name for one customer in fifty."""
    return cust_geo(spark, sf_dir).withColumn("r_name", F.when(F.col("c_custkey") % 50 == 7, F.lit("UNKNOWN")).otherwise(F.col("r_name")))


def order_geo(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders with their customer's geography."""
    o = load(spark, sf_dir, "orders", ["o_custkey", "o_orderstatus", "o_orderpriority"])
    g = cust_geo(spark, sf_dir)
    return o.join(g, o.o_custkey == g.c_custkey).drop("c_custkey")


def wide_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    """lineitem with orders and part: 23 columns."""
    li, o, p = (load(spark, sf_dir, t) for t in ("lineitem", "orders", "part"))
    return li.join(o, li.l_orderkey == o.o_orderkey).join(p, li.l_partkey == p.p_partkey)


VIEWS = {"cust_geo": cust_geo, "cust_geo_dirty": cust_geo_dirty, "order_geo": order_geo}


def relation(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table or one of VIEWS; ``name8``-style names take the first columns."""
    if name in VIEWS:
        return VIEWS[name](spark, sf_dir)
    base = name.rstrip("0123456789")
    df = load(spark, sf_dir, base)
    return df.select(*df.columns[: int(name[len(base) :])]) if base != name else df


def all_unique(spark: SparkSession, n: int, rows: int) -> DataFrame:
    """n columns of distinct values: n keys and n * (n - 1) dependencies hold."""
    return spark.range(rows).select(*((F.col("id") * (i + 1) + i).alias(f"k{i}") for i in range(n)))
