"""Mining against known results and against every baseline."""

import pytest
from pyspark.sql import functions as F

from depmine import workloads
from depmine.api import MineSpec, Session, find_keys, mine, mine_sql
from depmine.baselines.brute import mine_brute
from depmine.baselines.census import mine_census
from depmine.baselines.levelwise import mine_levelwise
from depmine.baselines.random_walk import mine_random_walk
from depmine.compare import compare
from depmine.errors import afd_error, afd_error_composite, aucc_error, composite_may_hold, minority_rows, suggest_repairs, violating_pairs, violations
from depmine.plans.agree import agree_census, exhaustive_sample, focused_samples
from depmine.plans.encode import encode
from depmine.plans.paircount import PairCounts
from depmine.plans.partition import afd_viol_from_partition, intersect, partition_stats, strip
from depmine.rank import deviation, prune_features, rank, score, top_k
from depmine.sources.views import all_unique, people, relation


@pytest.fixture(scope="module")
def person(spark):
    return people(spark)


@pytest.fixture(scope="module")
def session(person):
    s = Session(person)
    yield s
    s.close()


def test_errors_of_the_running_example(person, session):
    assert afd_error(person, ["first_name"], "gender") == pytest.approx(0.2)
    assert aucc_error(person, ["first_name", "last_name"]) == pytest.approx(0.1)
    assert afd_error(person, [], "gender") == pytest.approx(12 / 20)
    assert [session.counts.get(1 << i) for i in range(5)] == [6, 4, 8, 8, 12]
    assert afd_error_composite(person, ["first_name"], ["gender", "zip"]) >= afd_error(person, ["first_name"], "zip")
    assert composite_may_hold([0.0, 0.1], 0.1) and not composite_may_hold([0.2, 0.0], 0.1)


def test_monotonicity(session):
    every = session.counts.fill(range(32))
    for m in range(32):
        for i in range(5):
            assert every[m] >= every[m | 1 << i]
            for a in range(5):
                if a != i and not m >> a & 1:
                    assert every[m] - every[m | 1 << a] >= every[m | 1 << i] - every[m | 1 << i | 1 << a]


def test_partitions(person, session):
    enc = session.enc
    last = strip(enc, 2)
    assert {r["n"] for r in last.groups().collect()} == {2} and last.df.count() == 4
    both = intersect(strip(enc, 1), enc, 2)
    assert partition_stats(both).first().asDict() == {"rows": 2, "clusters": 1, "pairs": 2}
    for mask in range(1, 32):
        assert int(partition_stats(session.partitions.retrieve(mask)).first()["pairs"]) == session.counts.get(mask)
    for rhs in (2, 4):
        assert afd_viol_from_partition(strip(enc, 1), enc, rhs) == session.counts.get(1) - session.counts.get(1 | 1 << rhs)
    session.partitions.halve()


def test_agree_sets(session):
    census = {r["mask"]: r["cnt"] for r in agree_census(session.enc).collect()}
    # pairs (1,2), (2,4): gender, town; (1,5), (4,5): first name, town; ...
    assert census[0b10100] == 4 and census[0b10001] == 4 and sum(census.values()) == 20
    zips = exhaustive_sample(session.enc, 8, session.counts.get(8))
    assert zips.draws == 8 and zips.count(8) == 8
    assert zips.estimate_pairs(8, 4) == session.counts.get(8) - session.counts.get(24)


@pytest.mark.parametrize(("e", "n"), [("0", (0, 10)), ("0.01", (0, 10)), ("0.1", (5, 15)), ("0.2", (5, 17))])
@pytest.mark.parametrize("k", [0, 1, 1000])
def test_running_example(session, e, n, k):
    deps, report = session.mine(MineSpec.of(e, sample_size=k, sample_from=0))
    assert (report.n_aucc, report.n_afd) == n and report.complete
    for other in (mine_levelwise, mine_random_walk, mine_census):
        assert other(session, MineSpec.of(e))[0] == deps


def test_ranking_of_the_running_example(session):
    assert deviation(6, 8, 2, 20) == pytest.approx(-0.38832, abs=1e-4)
    assert score(-0.38832, 1 / 3) == pytest.approx(0.31531, abs=1e-4)
    assert score(0.0, 0.5) is None and deviation(0, 0, 0, 20) is None
    ranked = rank(session, session.mine(MineSpec.of("0.1"))[0])
    assert ranked.count() == 15
    assert top_k(ranked, 3).count() == 3


# known counts (keys, dependencies) of the small tables at errors 0, 0.01, 0.05
KNOWN = {"customer": ((3, 12), (4, 15), (4, 16)), "part": ((3, 13), (8, 34), (5, 25)), "orders": ((4, 16), (4, 20), (4, 20)), "events": ((4, 17), (4, 20), (5, 24))}


@pytest.mark.parametrize("table", sorted(KNOWN))
def test_known_counts(spark, small, table):
    df = relation(spark, small, table)
    s = Session(df)
    for e, n in zip(("0", "0.01", "0.05"), KNOWN[table], strict=True):
        deps, r = s.mine(MineSpec.of(e, sample_size=100, sample_from=0))
        assert (r.n_aucc, r.n_afd) == n
        assert mine_levelwise(s, MineSpec.of(e))[0] == deps
    if table == "customer":
        assert mine_brute(s, df, MineSpec.of("0.05"))[0] == deps
    s.close()


def test_lineitem_counts(spark, small):
    s = Session(relation(spark, small, "lineitem"))
    _, r = s.mine(MineSpec.of("0.05"))
    assert (r.n_aucc, r.n_afd) == (16, 152)
    assert 0 < r.calculations and r.calc_lower_bound >= r.n_deps
    s.close()


def test_parallel_and_guards(spark, small):
    s = Session(relation(spark, small, "part"))
    deps, r = s.mine(MineSpec.of("0.01", sample_from=0))
    assert r.estimates and r.samples
    exact, r = s.mine(MineSpec.of("0.01"))
    assert exact == deps and not r.estimates
    assert s.mine(MineSpec.of("0.01", parallel=False, seed=9, sample_from=0))[0] == deps
    assert s.mine(MineSpec.of("0.01", focus=False, sample_from=0))[0] == deps
    short, r = s.mine(MineSpec.of("0", max_lhs=1))
    assert not r.complete and {d.lhs.bit_count() for d in short} == {1}
    assert set(short) == {d for d in s.mine(MineSpec.of("0"))[0] if d.lhs.bit_count() == 1}
    s.forget()
    _, r = s.mine(MineSpec.of("0.01", time_limit=0.0))
    assert not r.complete
    split, _ = s.mine(MineSpec.of("0.01", e_afd="0.05", e_aucc="0.01"))
    assert {d for d in split if d.kind == "aucc"} == {d for d in deps if d.kind == "aucc"}
    s.close()


def test_synthetic_counts(spark):
    assert mine(all_unique(spark, 4, 50), "0").count() == 16
    one = spark.range(30).select(*(F.lit(1).alias(f"k{i}") for i in range(3)))
    assert mine(one, "0").count() == 6
    assert mine(one, "0", allow_empty_lhs=True).where("lhs_size = 0 and kind = 'afd'").count() == 3


def test_edges(spark):
    empty = spark.createDataFrame([], "a int, b string")
    assert mine(empty, "0").count() == 4
    assert mine(empty.union(spark.createDataFrame([(1, "x")], "a int, b string")), "0").count() == 4
    single = spark.createDataFrame([(1,), (1,), (2,)], "a int")
    assert mine(single, "0.5").count() == 1 and mine(single, "0").count() == 0
    twice = spark.createDataFrame([(1, 2), (2, 3), (3, 4)] * 2, "a int, b int")
    assert find_keys(twice, "0").count() == 0
    assert find_keys(twice, "0.2").count() == 2


def test_nulls_and_types(spark):
    rows = [(None, "x", float("nan"), [1]), (None, "x", float("nan"), [1]), (1, None, 0.0, [2]), (2, "y", -0.0, None)]
    df = spark.createDataFrame(rows, "a int, b string, c double, d array<int>")
    equal = PairCounts(encode(df))
    assert [equal.get(1 << i) for i in range(4)] == [2, 2, 4, 2]
    apart = PairCounts(encode(df, null_equal=False))
    assert [apart.get(1 << i) for i in range(4)] == [0, 2, 4, 2]
    maps = spark.createDataFrame([({"k": 1},), ({"k": 1},), ({"k": 2},)], "m map<string,int>")
    assert PairCounts(encode(maps)).get(1) == 2
    dense = encode(df.select("a", "b"), dense=True)
    assert PairCounts(dense).get(3) == 2


def test_wide_tables(spark):
    df = spark.range(12).select(*((F.col("id") % (2 + i % 3)).cast("int").alias(f"w{i}") for i in range(66)))
    counts = PairCounts(encode(df))
    assert counts.fill([1 << 65, 1 << 65 | 1 << 62, (1 << 66) - 1]) == {1 << 65: 24, 1 << 65 | 1 << 62: 24, (1 << 66) - 1: 0}


def test_estimates_are_unbiased(spark, small):
    s = Session(relation(spark, small, "lineitem").select("l_quantity", "l_discount", "l_returnflag"))
    for focus in (0, 4):
        study = workloads.estimator_study(s, focus, 4, 1, 400, 12, 0.02)
        spread = study["std"] / 12**0.5
        assert abs(study["mean"] - study["truth"]) <= 4 * max(spread, 1e-4)
        assert study["within"] >= study["bound"] - 0.3
    a = focused_samples(s.enc, {4: 50}, 3)[4]
    b = focused_samples(s.enc, {4: 50}, 3)[4]
    assert (a.masks == b.masks).all() and (a.counts == b.counts).all()
    assert all(int(m) & 4 for m in a.masks)
    assert a.frame_count(spark, 4).first()["hits"] == 50
    s.close()


def test_violations_and_repairs(spark, small):
    dirty = relation(spark, small, "cust_geo_dirty")
    bad = minority_rows(dirty, ["n_name"], "r_name")
    assert bad.where("r_name <> 'UNKNOWN'").count() <= bad.count()
    assert suggest_repairs(dirty, ["n_regionkey"], "r_name").where("suggested = 'UNKNOWN'").count() == 0
    assert violations(dirty, ["n_regionkey"], "r_name").count() >= bad.count()
    assert violating_pairs(dirty, ["n_regionkey"], "r_name", "c_custkey", 5).count() == 5


def test_planted_rules_rank_first(spark, small):
    s = Session(relation(spark, small, "cust_geo"))
    ranked = rank(s, s.mine(MineSpec.of("0.01"))[0])
    top = [(r["lhs"], r["rhs"]) for r in top_k(ranked, 6).collect()]
    assert (["c_nationkey"], "n_name") in top and (["n_name"], "c_nationkey") in top
    kept = prune_features(ranked, s.enc.names)
    assert "n_name" not in kept and "c_nationkey" in kept
    s.close()


def test_naive_census_is_measured(spark, small):
    s = Session(relation(spark, small, "part"))
    row = workloads.naive_accuracy(s, "0.01").first()
    assert row["n_true"] == 42 and row["n_right"] <= row["n_found"]
    same = s.frame(s.mine(MineSpec.of("0.01"))[0])
    assert compare(same, same).first()["recall"] == 1.0
    s.close()


@pytest.mark.parametrize("table", ["customer", "part"])
def test_census_of_many_rows_is_whole(spark, small, table):
    s = Session(relation(spark, small, table))
    compared = sorted(agree_census(s.enc).collect())
    assert sorted(agree_census(s.enc, most_rows=100).collect()) == compared
    assert sum(r["cnt"] for r in compared) == s.enc.total
    spec = MineSpec.of("0.01")
    for mode in ("naive", "exact"):
        assert mine_census(s, spec, mode, most_rows=100)[0] == mine_census(s, spec, mode)[0]
    s.close()


def test_census_counts_nulls_alike(spark):
    df = spark.range(400).selectExpr("IF(id % 3 = 0, NULL, id % 7) AS a", "IF(id % 5 = 0, NULL, id % 4) AS b", "id AS c", "id % 2 AS d")
    for null_equal in (True, False):
        s = Session(df, null_equal)
        assert sorted(agree_census(s.enc, most_rows=100).collect()) == sorted(agree_census(s.enc).collect())
        s.close()


@pytest.mark.parametrize("null_equal", [True, False])
def test_sets_of_a_pivot_are_counted_by_one_shuffle(spark, null_equal):
    df = spark.range(2000).selectExpr("IF(id % 3 = 0, NULL, id % 7) AS a", "IF(id % 5 = 0, NULL, id % 400) AS b", "id DIV 2 AS c", "id % 2 AS d", "id % 1300 AS e", "id % 90 AS f")
    enc = encode(df, null_equal)
    want = PairCounts(enc).fill(range(1, 64))
    for pivot_rows in (2, 100, 200_000):  # sets without a pivot are counted as before
        counts = PairCounts(enc, few_rows=0, pivot_rows=pivot_rows)
        assert counts.fill(range(1, 64)) == want
        counts.release()
    ahead = PairCounts(enc, few_rows=0)
    ahead.fill_ahead([0b000101])
    jobs = ahead.jobs
    assert ahead.fill([0b110100, 0b001100, 0b111111]) == {m: want[m] for m in (0b110100, 0b001100, 0b111111)} and ahead.jobs == jobs
    enc.release()


def test_columns_of_many_values_need_no_lookup(spark):
    df = spark.range(3000).selectExpr("IF(id < 2000, id DIV 2, id) AS a", "id % 5 AS b", "IF(id % 7 = 0, NULL, id % 900) AS c")
    coded, hashed = encode(df), encode(df, few_codes=10)
    assert hashed.uncoded == 0b001 and not coded.uncoded and hashed.single == coded.single
    assert PairCounts(hashed).fill(range(1, 8)) == PairCounts(coded).fill(range(1, 8))
    assert PairCounts(hashed, few_rows=0, pivot_rows=2, rollup_share=0.9).fill(range(1, 8)) == PairCounts(coded).fill(range(1, 8))
    assert partition_stats(strip(hashed, 1)).first() == partition_stats(strip(coded, 1)).first()
    assert strip(hashed, 1).df.count() == 2000 == strip(coded, 1).df.count()
    assert sorted(agree_census(hashed).collect()) == sorted(agree_census(coded).collect())


def test_cube_of_many_rows_is_counted_by_pivots(spark, small):
    from depmine.baselines.brute import cube_pairs

    df = relation(spark, small, "lineitem").select("l_returnflag", "l_suppkey", "l_quantity", "l_tax")
    assert sorted(cube_pairs(df, cube_rows=1000).collect()) == sorted(cube_pairs(df).collect())
    assert "Expand" not in cube_pairs(df, cube_rows=1000)._jdf.queryExecution().toString()


def test_decimal_sum_beyond_64_bits(spark, tmp_path):
    from depmine.queries import QUERIES

    spark.createDataFrame([(1 << 40,), (1 << 40,), (3,)], "l_partkey long").write.parquet(str(tmp_path / "lineitem.parquet"))
    out = QUERIES["op_decimal_sum"](spark, str(tmp_path))
    assert int(out.first()["s"]) == (1 << 81) + 9


def test_sql_entry_and_plans(spark, small):
    relation(spark, small, "nation").createOrReplaceTempView("t_nation")
    mine_sql(spark, "t_nation", "t_found", "0.01")
    assert spark.sql("SELECT count(*) AS n FROM t_found").first()["n"] == 6
    from depmine.plans.paircount import pair_count_frame

    plan = pair_count_frame(relation(spark, small, "lineitem"), ["l_partkey"])._jdf.queryExecution().toString()
    assert "CartesianProduct" not in plan and "Window" not in plan and "ReadSchema: struct<l_partkey:bigint>" in plan
