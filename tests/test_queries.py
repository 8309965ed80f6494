"""A selection of registered queries against their SQL in DuckDB, on the smallest data; names and shapes of the rest."""

import datetime
import decimal

import duckdb
import pytest

import __spark_entry__ as entry
from depmine.queries import ORACLE_SQL, QUERIES

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SLOW = ("mine_", "levelwise", "walk", "census", "brute", "no_sampling", "unfocused", "serial", "threshold", "afd_error", "aucc_error", "find_keys")
FAST = sorted(n for n in ORACLE_SQL if not n.startswith(SLOW))
SOME = ["mine_both_customer_1pct", "mine_both_cust_geo_dirty_1pct", "mine_afd_part_1pct", "threshold_split_part", "brute_customer", "aucc_error_part"]


def norm(v):
    if isinstance(v, decimal.Decimal):
        v = float(v)
    if isinstance(v, float):
        return float(f"{v:.9g}")
    if isinstance(v, datetime.datetime):
        return v.replace(tzinfo=None).isoformat()
    return v


@pytest.fixture(scope="module")
def duck(small):
    con = duckdb.connect()
    con.execute("SET TimeZone='UTC'")
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{small}/{t}.parquet')")
    return con


@pytest.mark.parametrize("name", FAST + SOME)
def test_query_equals_sql(spark, small, duck, name):
    df = QUERIES[name](spark, small)
    cols = sorted(df.columns)
    found = sorted(([norm(r[c]) for c in cols] for r in df.collect()), key=repr)
    r = duck.execute(ORACLE_SQL[name])
    names = [d[0] for d in r.description]
    assert sorted(names) == cols
    want = sorted(([norm(x[names.index(c)]) for c in cols] for x in r.fetchall()), key=repr)
    assert found == want


def test_entry_has_all(spark):
    assert set(QUERIES) <= set(entry.queries()) and set(ORACLE_SQL) <= set(entry.oracle_sql())
    assert entry.entry(spark).count() == 19
