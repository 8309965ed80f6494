"""Queries of the mining methods and the operators around them, with DuckDB SQL where SQL can say the same."""

from __future__ import annotations

import tempfile
from collections.abc import Callable
from itertools import combinations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from depmine import operators, sources, workloads
from depmine.api import MineSpec, Session
from depmine.attrset import names
from depmine.baselines.brute import cube_pairs, mine_brute
from depmine.baselines.census import mine_census
from depmine.baselines.levelwise import mine_levelwise
from depmine.baselines.random_walk import mine_random_walk
from depmine.bounds import bound_focused
from depmine.compare import compare
from depmine.errors import afd_frame, minority_rows, suggest_repairs, violating_groups, violations
from depmine.functions.exprs import agree_mask
from depmine.functions.udfs import agreeing_pairs, mask_names, subsets
from depmine.plans.agree import agree_census, exhaustive_sample, focused_samples
from depmine.plans.partition import intersect, partition_stats, strip
from depmine.rank import rank, top_k
from depmine.sources.views import relation
from depmine.streaming.monitor import IncrementalPairs, open_stream, windowed_error

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLE_SQL: dict[str, str] = {}

COLUMNS = {
    "region": ["r_regionkey", "r_name"],
    "nation": ["n_nationkey", "n_name", "n_regionkey"],
    "supplier": ["s_suppkey", "s_name", "s_nationkey", "s_acctbal"],
    "customer": ["c_custkey", "c_name", "c_nationkey", "c_acctbal", "c_mktsegment"],
    "part": ["p_partkey", "p_name", "p_brand", "p_type", "p_size", "p_retailprice"],
    "orders": ["o_orderkey", "o_custkey", "o_orderstatus", "o_totalprice", "o_orderdate", "o_orderpriority"],
    "lineitem": ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate"],
    "events": ["event_id", "ts", "user_id", "event_type", "value", "props"],
    "documents": ["doc_id", "text", "lang", "source", "n_chars"],
    "labels": ["doc_id", "quality", "toxic"],
    "conversations": ["conv_id", "turn", "role", "text"],
    "pages": ["page_id", "url", "html"],
    "benchmark": ["item_id", "text"],
    "embeddings": ["vec_id", "embedding", "label"],
    "cust_geo": ["c_custkey", "c_nationkey", "c_mktsegment", "n_name", "n_regionkey", "r_name"],
    "order_geo": ["o_custkey", "o_orderstatus", "o_orderpriority", "c_nationkey", "c_mktsegment", "n_name", "n_regionkey", "r_name"],
}
COLUMNS["cust_geo_dirty"] = COLUMNS["cust_geo"]
_GEO = "customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"
SQL_VIEWS = {
    "cust_geo": f"(SELECT c_custkey, c_nationkey, c_mktsegment, n_name, n_regionkey, r_name FROM {_GEO})",
    "cust_geo_dirty": f"(SELECT c_custkey, c_nationkey, c_mktsegment, n_name, n_regionkey, CASE WHEN c_custkey % 50 = 7 THEN 'UNKNOWN' ELSE r_name END AS r_name FROM {_GEO})",
    "order_geo": f"(SELECT o_custkey, o_orderstatus, o_orderpriority, c_nationkey, c_mktsegment, n_name, n_regionkey, r_name FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey)",
}


def _columns(t: str) -> list[str]:
    base = t.rstrip("0123456789")
    return COLUMNS[base][: int(t[len(base) :])] if base != t and t not in COLUMNS else COLUMNS[t]


def _from(t: str) -> str:
    return SQL_VIEWS.get(t, t.rstrip("0123456789"))


def register(name: str, sql: str | None = None) -> Callable[[Query], Query]:
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if sql:
            ORACLE_SQL[name] = sql
        return f

    return add


# --- single errors ------------------------------------------------------------


def _errors(t: str, kind: str) -> Query:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        s = Session(relation(spark, sf_dir, t))
        lhs = [1 << i for i in range(s.enc.n)] + [1 << i | 1 << j for i, j in combinations(range(s.enc.n), 2)]
        cands = [(m, -1) for m in lhs] if kind == "aucc" else [(m, a) for m in lhs for a in range(s.enc.n) if not m >> a & 1]
        pairs = s.counts.fill({m for m, _ in cands} | {m | 1 << a for m, a in cands if a >= 0})
        total, cols = s.enc.total, s.enc.names
        rows = []
        for m, a in cands:
            viol = pairs[m] - (pairs[m | 1 << a] if a >= 0 else 0)
            rows.append((",".join(names(m, cols)), cols[a] if a >= 0 else "", viol, viol / total if total else 0.0))
        s.close()
        return spark.createDataFrame(rows, "lhs string, rhs string, viol long, error double")

    return query


def _pairs_sql(cols: list[str], t: str) -> str:
    return f"(SELECT CAST(coalesce(sum(n * (n - 1)), 0) AS BIGINT) FROM (SELECT count(*) AS n FROM {_from(t)} GROUP BY {', '.join(cols)}))"


def _errors_sql(t: str, kind: str) -> str:
    cols, parts = _columns(t), []
    lhs = [(c,) for c in cols] + list(combinations(cols, 2))
    sets = {frozenset(x) for x in lhs} | ({frozenset((*x, a)) for x in lhs for a in cols} if kind == "afd" else set())
    counts = " UNION ALL ".join(f"SELECT '{','.join(c for c in cols if c in s)}' AS s, {_pairs_sql([c for c in cols if c in s], t)} AS p" for s in sorted(sets, key=sorted))
    total = f"(SELECT count(*) * (count(*) - 1) FROM {_from(t)})"
    for x in lhs:
        key = ",".join(x)
        if kind == "aucc":
            parts.append(f"SELECT '{key}' AS lhs, '' AS rhs, '{key}' AS a, NULL AS b")
        else:
            parts += [f"SELECT '{key}' AS lhs, '{a}' AS rhs, '{key}' AS a, '{','.join(c for c in cols if c in (*x, a))}' AS b" for a in cols if a not in x]
    return f"WITH c AS ({counts}), k AS ({' UNION ALL '.join(parts)}) SELECT lhs, rhs, CAST(x.p - coalesce(y.p, 0) AS BIGINT) AS viol, CAST(x.p - coalesce(y.p, 0) AS DOUBLE) / {total} AS error FROM k JOIN c x ON x.s = k.a LEFT JOIN c y ON y.s = k.b"


for _t in ("customer", "part", "orders", "events"):
    for _k in ("aucc", "afd"):
        register(f"{_k}_error_{_t}", _errors_sql(_t, _k))(_errors(_t, _k))
register("aucc_error_lineitem", _errors_sql("lineitem", "aucc"))(_errors("lineitem", "aucc"))


# --- mining ---------------------------------------------------------------------


def _cube_sql(t: str) -> str:
    cols = _columns(t)
    mask = " + ".join(f"((1 - GROUPING({c})) << {i})" for i, c in enumerate(cols))
    return f"p AS (SELECT mask, CAST(coalesce(sum(n * (n - 1)), 0) AS BIGINT) AS pairs FROM (SELECT CAST({mask} AS BIGINT) AS mask, count(*) AS n FROM {_from(t)} GROUP BY CUBE ({', '.join(cols)})) GROUP BY mask)"


def _union_sql(t: str) -> str:
    cols, parts = _columns(t), []
    for m in range(1, 1 << len(cols)):
        parts.append(f"SELECT CAST({m} AS BIGINT) AS mask, {_pairs_sql(names(m, cols), t)} AS pairs")
    return f"p AS ({' UNION ALL '.join(parts)})"


def mine_sql_text(t: str, e_afd: str, e_aucc: str, kinds: tuple[str, ...] = ("aucc", "afd"), counts: str | None = None) -> str:
    """Errors of all candidates from a cube, then those within their threshold without a smaller one within it."""
    cols = _columns(t)
    parts = []
    if "aucc" in kinds:
        parts.append("SELECT 'aucc' AS kind, -1 AS rhs, mask AS lhs, pairs AS viol FROM p WHERE mask <> 0")
    if "afd" in kinds:
        parts += [f"SELECT 'afd' AS kind, {a} AS rhs, x.mask AS lhs, x.pairs - y.pairs AS viol FROM p x JOIN p y ON y.mask = (x.mask | {1 << a}) WHERE x.mask <> 0 AND (x.mask & {1 << a}) = 0" for a in range(len(cols))]
    share = {"aucc": e_aucc, "afd": e_afd}
    limit = " OR ".join(f"(kind = '{k}' AND CAST(viol AS HUGEINT) * 100 <= CAST({round(float(share[k]) * 100)} AS HUGEINT) * (SELECT t FROM total))" for k in kinds)
    lhs = ", ".join(f"CASE WHEN (lhs & {1 << i}) <> 0 THEN '{c}' END" for i, c in enumerate(cols))
    rhs = " ".join(f"WHEN {i} THEN '{c}'" for i, c in enumerate(cols))
    return f"""WITH {counts or _cube_sql(t)},
        total AS (SELECT count(*) * (count(*) - 1) AS t FROM {_from(t)}),
        cand AS ({' UNION ALL '.join(parts)}),
        ok AS (SELECT * FROM cand WHERE {limit})
        SELECT kind, concat_ws(',', {lhs}) AS lhs, CASE rhs {rhs} ELSE '' END AS rhs, CAST(bit_count(lhs) AS BIGINT) AS lhs_size, CAST(viol AS BIGINT) AS viol_pairs, CAST(viol AS DOUBLE) / (SELECT t FROM total) AS error
        FROM ok o WHERE NOT EXISTS (SELECT 1 FROM ok x WHERE x.kind = o.kind AND x.rhs = o.rhs AND x.lhs <> o.lhs AND (x.lhs & o.lhs) = x.lhs)"""


def naive_sql(t: str) -> str:
    """Minimal sets that lie in no agree set of over a hundredth of the pairs, on each space's columns, with their violating pairs."""
    cols = _columns(t)
    every = (1 << len(cols)) - 1
    spaces = ", ".join(f"('{'afd' if a >= 0 else 'aucc'}', {a}, {every & ~(1 << a) if a >= 0 else every})" for a in range(-1, len(cols)))
    lhs = ", ".join(f"CASE WHEN (m & {1 << i}) <> 0 THEN '{c}' END" for i, c in enumerate(cols))
    rhs = " ".join(f"WHEN {i} THEN '{c}'" for i, c in enumerate(cols))
    return f"""WITH census AS ({_census_sql(t)}), total AS (SELECT count(*) * (count(*) - 1) AS t FROM {t}),
        space(kind, rhs, u) AS (VALUES {spaces}),
        against AS (SELECT kind, rhs, mask & u AS a, sum(cnt) AS n FROM census, space WHERE rhs < 0 OR (mask >> greatest(rhs, 0)) & 1 = 0 GROUP BY ALL),
        bad AS (SELECT * FROM against WHERE n * 100 > (SELECT t FROM total)),
        cand AS (SELECT kind, rhs, CAST(x AS BIGINT) AS m FROM space, range(1, {every + 1}) r(x) WHERE CAST(x AS BIGINT) & u = CAST(x AS BIGINT)),
        ok AS (SELECT * FROM cand c WHERE NOT EXISTS (SELECT 1 FROM bad b WHERE b.kind = c.kind AND b.rhs = c.rhs AND b.a & c.m = c.m)),
        least AS (SELECT * FROM ok o WHERE NOT EXISTS (SELECT 1 FROM ok x WHERE x.kind = o.kind AND x.rhs = o.rhs AND x.m <> o.m AND x.m & o.m = x.m)),
        found AS (SELECT l.kind, l.rhs, l.m, CAST(coalesce(sum(g.n), 0) AS BIGINT) AS viol FROM least l LEFT JOIN against g ON g.kind = l.kind AND g.rhs = l.rhs AND g.a & l.m = l.m GROUP BY ALL)
        SELECT kind, concat_ws(',', {lhs}) AS lhs, CASE rhs {rhs} ELSE '' END AS rhs, CAST(bit_count(m) AS BIGINT) AS lhs_size, viol AS viol_pairs, CAST(viol AS DOUBLE) / (SELECT t FROM total) AS error FROM found"""


def _census_sql(t: str) -> str:
    bits = " + ".join(f"CASE WHEN a.{c} IS NOT DISTINCT FROM b.{c} THEN {1 << i} ELSE 0 END" for i, c in enumerate(_columns(t)))
    key = _columns(t)[0]
    return f"SELECT CAST({bits} AS BIGINT) AS mask, 2 * count(*) AS cnt FROM {t} a JOIN {t} b ON a.{key} < b.{key} GROUP BY 1"


def flat(result: DataFrame) -> DataFrame:
    """A mining result with plain columns."""
    return result.select("kind", F.array_join("lhs", ",").alias("lhs"), F.coalesce("rhs", F.lit("")).alias("rhs"), F.col("lhs_size").cast("long").alias("lhs_size"), F.col("viol_pairs").cast("long").alias("viol_pairs"), "error")


def _mining(t: str, method: str, **spec) -> Query:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        df = relation(spark, sf_dir, t)
        s = Session(df)
        what = MineSpec.of(spec.get("e_max", "0.01"), **{k: v for k, v in spec.items() if k not in ("e_max", "mode")})
        run = {"main": lambda: s.mine(what), "levelwise": lambda: mine_levelwise(s, what), "walk": lambda: mine_random_walk(s, what), "census": lambda: mine_census(s, what, spec.get("mode", "exact")), "brute": lambda: mine_brute(s, df, what)}
        out = flat(s.frame(run[method]()[0]))
        s.close()
        return out

    return query


def _label(e: str) -> str:
    return {"0": "0", "0.01": "1pct", "0.05": "5pct"}[e]


for _t in ("nation", "supplier", "customer", "part", "orders", "events", "documents", "conversations", "labels", "cust_geo", "cust_geo_dirty", "order_geo", "lineitem8"):
    for _e in ("0", "0.01", "0.05"):
        register(f"mine_both_{_t}_{_label(_e)}", mine_sql_text(_t, _e, _e))(_mining(_t, "main", e_max=_e, sample_from=0 if _t.startswith(("cust_geo", "order_geo", "lineitem")) else 2_000_000))
for _t in ("region", "benchmark", "pages", "embeddings"):
    register(f"mine_both_{_t}_1pct", mine_sql_text(_t, "0.01", "0.01"))(_mining(_t, "main"))
for _t in ("part", "orders"):
    register(f"mine_aucc_{_t}_1pct", mine_sql_text(_t, "0.01", "0.01", ("aucc",)))(_mining(_t, "main", kinds={"aucc"}))
    register(f"mine_afd_{_t}_1pct", mine_sql_text(_t, "0.01", "0.01", ("afd",)))(_mining(_t, "main", kinds={"afd"}))
register("mine_lineitem9_1pct", mine_sql_text("lineitem9", "0.01", "0.01"))(_mining("lineitem9", "main"))
for _e in ("0", "0.01", "0.05"):
    register(f"mine_lineitem_{_label(_e)}", mine_sql_text("lineitem", _e, _e, counts=_union_sql("lineitem").replace("p AS (", "p AS (SELECT CAST(0 AS BIGINT) AS mask, CAST(0 AS BIGINT) AS pairs UNION ALL ")))(_mining("lineitem", "main", e_max=_e, sample_size=10_000, sample_from=0))
for _t in ("customer", "part"):
    for _m in ("levelwise", "walk", "census", "brute"):
        register(f"{_m}_{_t}", mine_sql_text(_t, "0.01", "0.01"))(_mining(_t, _m))
    register(f"census_naive_{_t}", naive_sql(_t))(_mining(_t, "census", mode="naive"))
    register(f"no_sampling_{_t}", mine_sql_text(_t, "0.01", "0.01"))(_mining(_t, "main", sample_size=0))
    register(f"unfocused_{_t}", mine_sql_text(_t, "0.01", "0.01"))(_mining(_t, "main", focus=False, sample_from=0))
    register(f"serial_{_t}", mine_sql_text(_t, "0.01", "0.01"))(_mining(_t, "main", parallel=False, sample_from=0))
register("threshold_split_part", mine_sql_text("part", "0.05", "0.01"))(_mining("part", "main", e_afd="0.05", e_aucc="0.01"))


@register("naive_accuracy_part", f"WITH f AS ({naive_sql('part')}), t AS ({mine_sql_text('part', '0.01', '0.01')}), n AS (SELECT (SELECT count(*) FROM f) AS n_found, (SELECT count(*) FROM t) AS n_true, (SELECT count(*) FROM f JOIN t USING (kind, lhs, rhs)) AS n_right) SELECT *, n_right / nullif(n_found, 0) AS precision, n_right / nullif(n_true, 0) AS recall FROM n")
def naive_accuracy_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = Session(relation(spark, sf_dir, "part"))
    spec = MineSpec.of("0.01")
    out = compare(s.frame(mine_census(s, spec, "naive")[0]), s.frame(s.mine(spec)[0]))
    return out


@register("report_part")
def report_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = Session(relation(spark, sf_dir, "part"))
    return s.mine(MineSpec.of("0.01"))[1].frame(spark)


# --- partitions, samples ------------------------------------------------------------

_SEVEN = ["l_returnflag", "l_linestatus", "l_discount", "l_tax", "l_linenumber", "l_quantity", "l_suppkey"]
COLUMNS["lineitem_seven"] = _SEVEN
SQL_VIEWS["lineitem_seven"] = "lineitem"


@register("cube_pairs_lineitem7", f"WITH {_cube_sql('lineitem_seven')} SELECT mask, pairs FROM p")
def cube_pairs_lineitem7(spark: SparkSession, sf_dir: str) -> DataFrame:
    return cube_pairs(sources.load(spark, sf_dir, "lineitem", _SEVEN)).select("mask", F.col("pairs").cast("long").alias("pairs"))


@register("partition_part", "SELECT n, count(*) AS clusters FROM (SELECT count(*) AS n FROM part GROUP BY p_brand, p_size HAVING count(*) > 1) GROUP BY n")
def partition_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How many groups of each size the stripped partition has."""
    s = Session(relation(spark, sf_dir, "part").select("p_brand", "p_size"))
    return strip(s.enc, 3).groups().groupBy("n").agg(F.count(F.lit(1)).alias("clusters"))


_STATS = "SELECT CAST(coalesce(sum(n), 0) AS BIGINT) AS \"rows\", count(*) AS clusters, CAST(coalesce(sum(n * (n - 1)), 0) AS BIGINT) AS pairs FROM (SELECT count(*) AS n FROM {t} GROUP BY {c} HAVING count(*) > 1)"


@register("partition_stats_lineitem", _STATS.format(t="lineitem", c="l_partkey, l_quantity"))
def partition_stats_lineitem(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = Session(sources.load(spark, sf_dir, "lineitem", ["l_partkey", "l_quantity"]))
    return _plain(partition_stats(strip(s.enc, 3)))


@register("intersect_lineitem", _STATS.format(t="lineitem", c="l_partkey, l_quantity, l_discount"))
def intersect_lineitem(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = Session(sources.load(spark, sf_dir, "lineitem", ["l_partkey", "l_quantity", "l_discount"]))
    return _plain(partition_stats(intersect(strip(s.enc, 3), s.enc, 4)))


@register("retrieve_part", _STATS.format(t="part", c="p_brand, p_type, p_size"))
def retrieve_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = Session(relation(spark, sf_dir, "part"))
    return _plain(partition_stats(s.partitions.retrieve(0b011100)))


def _plain(stats: DataFrame) -> DataFrame:
    return stats.select(*(F.col(c).cast("long").alias(c) for c in stats.columns))


@register("encode_lineitem", " UNION ALL ".join(f"SELECT '{c}' AS name, CAST(coalesce(sum(CASE WHEN n > 1 THEN 1 ELSE 0 END), 0) AS BIGINT) AS repeated, CAST(coalesce(sum(CASE WHEN n = 1 THEN 1 ELSE 0 END), 0) AS BIGINT) AS singletons FROM (SELECT count(*) AS n FROM lineitem GROUP BY {c})" for c in COLUMNS["lineitem"]))
def encode_lineitem(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = Session(relation(spark, sf_dir, "lineitem"))
    rows = [(c, s.counts.distinct[1 << i] - (s.enc.rows - s.counts.kept[1 << i]), s.enc.rows - s.counts.kept[1 << i]) for i, c in enumerate(s.enc.names)]
    s.close()
    return spark.createDataFrame(rows, "name string, repeated long, singletons long")


for _t in ("nation", "supplier"):
    register(f"agree_census_{_t}", _census_sql(_t))(lambda spark, sf_dir, t=_t: agree_census(Session(relation(spark, sf_dir, t)).enc))


@register("exhaustive_sample_supplier", f"WITH c AS ({_census_sql('supplier')}) SELECT mask, cnt FROM c WHERE (mask & 4) <> 0")
def exhaustive_sample_supplier(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = Session(relation(spark, sf_dir, "supplier"))
    x = exhaustive_sample(s.enc, 4, s.counts.get(4))
    return spark.createDataFrame([(int(m), int(c)) for m, c in zip(x.masks, x.counts, strict=True)], "mask long, cnt long")


@register("estimate_within_bound", "SELECT * FROM (VALUES ('l_quantity', 'l_discount', TRUE), ('l_returnflag', 'l_linestatus', TRUE), ('l_linenumber', 'l_tax', TRUE)) AS v(lhs, rhs, within)")
def estimate_within_bound(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Estimates of three dependencies from focused samples of 4000 draws lie within the distance that the bound gives a probability of at least 0.9999."""
    cols = ["l_quantity", "l_discount", "l_returnflag", "l_linestatus", "l_linenumber", "l_tax"]
    s = Session(sources.load(spark, sf_dir, "lineitem", cols))
    rows = []
    for a, b in ((0, 1), (2, 3), (4, 5)):
        pairs = s.counts.fill([1 << a, 1 << a | 1 << b])
        truth = (pairs[1 << a] - pairs[1 << a | 1 << b]) / s.enc.total
        x = focused_samples(s.enc, {1 << a: 4000}, 3)[1 << a]
        x.population = pairs[1 << a]
        share, eps = pairs[1 << a] / s.enc.total, 0.0
        while bound_focused(4000, truth, eps, share) < 0.9999:
            eps += share / 1000
        rows.append((cols[a], cols[b], abs(x.estimate_pairs(1 << a, b) / s.enc.total - truth) <= eps))
    s.close()
    return spark.createDataFrame(rows, "lhs string, rhs string, within boolean")


# --- ranking, violations, repairs ----------------------------------------------------


def _rank_sql(t: str, pairs: list[tuple[str, str]]) -> str:
    parts = [f"SELECT '{a}' AS lhs, '{b}' AS rhs, CAST({_pairs_sql([a], t)} AS DOUBLE) AS k, CAST({_pairs_sql([b], t)} AS DOUBLE) AS m, CAST({_pairs_sql([a, b], t)} AS DOUBLE) AS o" for a, b in pairs]
    return f"""WITH x AS ({' UNION ALL '.join(parts)}), total AS (SELECT CAST(count(*) * (count(*) - 1) AS DOUBLE) AS t FROM {_from(t)}),
        y AS (SELECT lhs, rhs, o / nullif(k, 0) AS c, (o - m * (k / t)) / sqrt(nullif(m * (k / t) * (1 - k / t) * (t - m) / (t - 1), 0)) AS h FROM x, total)
        SELECT lhs, rhs, round(h, 6) AS h, round(c, 9) AS c, round(c * sign(h) * ln(abs(nullif(h, 0))), 6) AS score FROM y"""


_GEO_PAIRS = [("c_nationkey", "n_name"), ("n_name", "c_nationkey"), ("n_name", "r_name"), ("n_regionkey", "r_name"), ("r_name", "n_regionkey"), ("c_mktsegment", "r_name")]


@register("rank_cust_geo", _rank_sql("cust_geo_dirty", _GEO_PAIRS))
def rank_cust_geo(spark: SparkSession, sf_dir: str) -> DataFrame:
    from depmine.spec import Dependency

    s = Session(relation(spark, sf_dir, "cust_geo_dirty"))
    at = {c: i for i, c in enumerate(s.enc.names)}
    r = rank(s, [Dependency("afd", at[b], 1 << at[a]) for a, b in _GEO_PAIRS])
    return r.select(F.array_join("lhs", ",").alias("lhs"), "rhs", F.round("h", 6).alias("h"), F.round("c", 9).alias("c"), F.round("score", 6).alias("score"))


def _rank_top_sql(t: str, n: int) -> str:
    """The best scores of the minimal dependencies at one hundredth, names as masks of the cube again."""
    cols = _columns(t)
    mask = " + ".join(f"CASE WHEN list_contains(string_split(lhs, ','), '{c}') THEN {1 << i} ELSE 0 END" for i, c in enumerate(cols))
    one = " ".join(f"WHEN '{c}' THEN {1 << i}" for i, c in enumerate(cols))
    return f"""WITH d AS (SELECT * FROM ({mine_sql_text(t, "0.01", "0.01", ("afd",))})), {_cube_sql(t)}, total AS (SELECT CAST(count(*) * (count(*) - 1) AS DOUBLE) AS t FROM {_from(t)}),
        k AS (SELECT lhs, rhs, {mask} AS x, CASE rhs {one} END AS a FROM d),
        v AS (SELECT lhs, rhs, CAST(px.pairs AS DOUBLE) AS k, CAST(pa.pairs AS DOUBLE) AS m, CAST(po.pairs AS DOUBLE) AS o FROM k JOIN p px ON px.mask = x JOIN p pa ON pa.mask = a JOIN p po ON po.mask = x | a),
        y AS (SELECT lhs, rhs, o / nullif(k, 0) AS c, (o - m * (k / t)) / sqrt(nullif(m * (k / t) * (1 - k / t) * (t - m) / (t - 1), 0)) AS h FROM v, total)
        SELECT lhs, rhs, round(h, 6) AS h, round(c, 9) AS c, round(c * sign(h) * ln(abs(nullif(h, 0))), 6) AS score FROM y ORDER BY score DESC NULLS LAST, lhs, rhs LIMIT {n}"""


@register("rank_top_cust_geo", _rank_top_sql("cust_geo_dirty", 10))
def rank_top_cust_geo(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = Session(relation(spark, sf_dir, "cust_geo_dirty"))
    ranked = rank(s, s.mine(MineSpec.of("0.01"))[0]).withColumn("score", F.round("score", 6))
    return top_k(ranked, 10).select(F.array_join("lhs", ",").alias("lhs"), "rhs", F.round("h", 6).alias("h"), F.round("c", 9).alias("c"), "score")


# --- experiments: what must not depend on the method, the sample or the prefix ---------


def _found(reports: list, labels: list) -> list[tuple]:
    return [(str(x), r.n_aucc, r.n_afd) for x, r in zip(labels, reports, strict=True)]


def _counts_sql(labelled: list[tuple[str, str]]) -> str:
    return " UNION ALL ".join(f"SELECT '{x}' AS run, count(*) FILTER (WHERE kind = 'aucc') AS n_aucc, count(*) FILTER (WHERE kind = 'afd') AS n_afd FROM ({sql})" for x, sql in labelled)


_RUNS = "run string, n_aucc long, n_afd long"
_SIZES, _WIDTHS = (0, 10, 1000, 10_000), (2, 3, 4, 5, 6)


@register("exp_sample_sizes_part", _counts_sql([(str(k), mine_sql_text("part", "0.01", "0.01")) for k in _SIZES]))
def exp_sample_sizes_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Results for growing samples; the reports' calculations are in ``workloads.sample_sizes``."""
    return spark.createDataFrame(_found(workloads.sample_sizes(spark, sf_dir, "part", _SIZES), list(_SIZES)), _RUNS)


@register("exp_columns_part", _counts_sql([(str(m), mine_sql_text(f"part{m}", "0.01", "0.01")) for m in _WIDTHS[:-1]] + [("6", mine_sql_text("part", "0.01", "0.01"))]))
def exp_columns_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Results for growing prefixes of the columns."""
    return spark.createDataFrame(_found(workloads.cols(spark, sf_dir, "part", _WIDTHS, e_max="0.01"), list(_WIDTHS)), _RUNS)


_SHARES = (10, 25, 50, 100)


@register("exp_rows_orders")
def exp_rows_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Results and rows for growing shares of the rows."""
    reports = workloads.rows(spark, sf_dir, "orders", ["o_orderkey"], _SHARES, e_max="0.01")
    return spark.createDataFrame([(str(x), r.rows, r.n_aucc, r.n_afd) for x, r in zip(_SHARES, reports, strict=True)], "run string, rows long, n_aucc long, n_afd long")


_METHODS = ("separate-and-conquer", "separate-and-conquer serial", "level-wise", "random walk", "all-pairs exact")


@register("exp_methods_customer", _counts_sql([(m, mine_sql_text("customer", "0.05", "0.05")) for m in _METHODS]))
def exp_methods_customer(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every sound method finds the same."""
    return spark.createDataFrame(_found(workloads.efficiency(spark, sf_dir, ["customer"], ("0.05",), _METHODS), list(_METHODS)), _RUNS)


@register("violations_dirty", f"SELECT c_custkey, n_regionkey, r_name FROM {SQL_VIEWS['cust_geo_dirty']} WHERE n_regionkey IN (SELECT n_regionkey FROM {SQL_VIEWS['cust_geo_dirty']} GROUP BY n_regionkey HAVING count(DISTINCT r_name) > 1)")
def violations_dirty(spark: SparkSession, sf_dir: str) -> DataFrame:
    return violations(relation(spark, sf_dir, "cust_geo_dirty"), ["n_regionkey"], "r_name").select("c_custkey", "n_regionkey", "r_name")


@register("violating_groups_dirty", f"SELECT n_name, CAST(sum(n) AS BIGINT) AS \"rows\", count(*) AS \"values\", CAST(sum(n) * sum(n) - sum(n * n) AS BIGINT) AS pairs FROM (SELECT n_name, r_name, count(*) AS n FROM {SQL_VIEWS['cust_geo_dirty']} GROUP BY ALL) GROUP BY n_name HAVING count(*) > 1")
def violating_groups_dirty(spark: SparkSession, sf_dir: str) -> DataFrame:
    return violating_groups(relation(spark, sf_dir, "cust_geo_dirty"), ["n_name"], "r_name")


_REPAIRS = f"SELECT n_name, support, \"rows\", suggested FROM (SELECT n_name, n AS support, CAST(sum(n) OVER (PARTITION BY n_name) AS BIGINT) AS \"rows\", r_name AS suggested, row_number() OVER (PARTITION BY n_name ORDER BY n DESC, r_name) AS k, count(*) OVER (PARTITION BY n_name) AS v FROM (SELECT n_name, r_name, count(*) AS n FROM {SQL_VIEWS['cust_geo_dirty']} GROUP BY ALL)) WHERE k = 1 AND v > 1"


@register("repairs_dirty", _REPAIRS)
def repairs_dirty(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suggest_repairs(relation(spark, sf_dir, "cust_geo_dirty"), ["n_name"], "r_name")


@register("minority_rows_dirty", f"WITH s AS ({_REPAIRS}) SELECT c_custkey, r_name, suggested FROM {SQL_VIEWS['cust_geo_dirty']} d JOIN s USING (n_name) WHERE r_name <> suggested")
def minority_rows_dirty(spark: SparkSession, sf_dir: str) -> DataFrame:
    return minority_rows(relation(spark, sf_dir, "cust_geo_dirty"), ["n_name"], "r_name").select("c_custkey", "r_name", "suggested")


@register("composite_rhs_part", f"SELECT {_pairs_sql(['p_brand'], 'part')} - {_pairs_sql(['p_brand', 'p_type', 'p_size'], 'part')} AS viol, (SELECT count(*) * (count(*) - 1) FROM part) AS total")
def composite_rhs_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    return afd_frame(relation(spark, sf_dir, "part"), ["p_brand"], ["p_type", "p_size"]).select(F.col("viol").cast("long").alias("viol"), F.col("total").cast("long").alias("total"))


# --- streams --------------------------------------------------------------------------


def _scratch(spark: SparkSession) -> str:
    """A folder for states and checkpoints: shared where the session names one."""
    import uuid

    base = spark.conf.get("spark.checkpoint.dir", None) or tempfile.gettempdir()
    return f"{base.rstrip('/')}/stream-{uuid.uuid4().hex}"


@register("stream_pairs_events", f"SELECT {_pairs_sql(['user_id', 'event_type'], 'events')} AS pairs, (SELECT count(*) FROM events) AS \"rows\"")
def stream_pairs_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    at = _scratch(spark)
    upkeep = IncrementalPairs(spark, ["user_id", "event_type"], f"{at}/state")
    upkeep.run(open_stream(spark, f"{sf_dir}/events.parquet"), f"{at}/check")
    return spark.createDataFrame([(upkeep.pairs, upkeep.rows)], "pairs long, rows long")


@register("window_error_events", "SELECT time_bucket(INTERVAL 1 DAY, ts) AS window_start, CAST(sum(n) AS BIGINT) AS \"rows\", CAST(sum(n * n - same) AS BIGINT) AS viol, CAST(sum(n) * sum(n) - sum(n) AS BIGINT) AS total FROM (SELECT ts, user_id, sum(m) AS n, sum(m * m) AS same FROM (SELECT time_bucket(INTERVAL 1 DAY, ts) AS ts, user_id, event_type, count(*) AS m FROM events GROUP BY ALL) GROUP BY ALL) GROUP BY 1")
def window_error_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return windowed_error(sources.load(spark, sf_dir, "events"), "ts", ["user_id"], "event_type", "1 day", "0 seconds")


# --- operators around the methods -------------------------------------------------------


def _t(name: str, *columns: str) -> Callable[[SparkSession, str], DataFrame]:
    return lambda spark, sf_dir: sources.load(spark, sf_dir, name, list(columns) or None)


def op(name: str, sql: str | None, table: str, *columns: str):
    def add(f: Callable[[DataFrame], DataFrame]) -> None:
        register(f"op_{name}", sql)(lambda spark, sf_dir: f(_t(table, *columns)(spark, sf_dir)))

    return add



def rows_n() -> Column:
    return F.count(F.lit(1)).alias("n")



op("scan", "SELECT n_nationkey, n_name FROM nation", "nation", "n_nationkey", "n_name")(lambda d: d)
op("projection", "SELECT o_orderkey, CAST(year(o_orderdate) AS BIGINT) AS y FROM orders", "orders")(lambda d: d.select("o_orderkey", F.year("o_orderdate").cast("long").alias("y")))
op("filter", "SELECT l_orderkey, l_linenumber FROM lineitem WHERE l_quantity BETWEEN 10 AND 20 AND l_returnflag IN ('A', 'R')", "lineitem")(lambda d: d.where(F.col("l_quantity").between(10, 20) & F.col("l_returnflag").isin("A", "R")).select("l_orderkey", "l_linenumber"))
op("like", "SELECT c_custkey FROM customer WHERE c_mktsegment LIKE 'B%' AND c_name IS NOT NULL", "customer")(lambda d: d.where(F.col("c_mktsegment").like("B%") & F.col("c_name").isNotNull()).select("c_custkey"))
op("null_safe", "SELECT count(*) AS n FROM nation WHERE nullif(n_regionkey, 1) IS NOT DISTINCT FROM NULL", "nation")(lambda d: d.where(F.nullif(F.col("n_regionkey"), F.lit(1)).eqNullSafe(F.lit(None))).agg(rows_n()))
op("hash_agg", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY ALL", "lineitem")(lambda d: d.groupBy("l_returnflag", "l_linestatus").agg(rows_n()))
op("distinct_counts", "SELECT count(DISTINCT p_brand) AS brands, count(DISTINCT p_type) AS types FROM part", "part")(lambda d: d.agg(F.countDistinct("p_brand").alias("brands"), F.countDistinct("p_type").alias("types")))
op("approx_distinct", None, "lineitem")(lambda d: d.agg(F.approx_count_distinct("l_partkey", 0.02).alias("parts")))
op("cube", "SELECT l_returnflag, l_linestatus, CAST(GROUPING(l_returnflag) * 2 + GROUPING(l_linestatus) AS BIGINT) AS gid, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)", "lineitem")(lambda d: d.cube("l_returnflag", "l_linestatus").agg(F.grouping_id().alias("gid"), rows_n()))
op("rollup", "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY ROLLUP (o_orderstatus, o_orderpriority)", "orders")(lambda d: d.rollup("o_orderstatus", "o_orderpriority").agg(rows_n()))
op("two_level", "SELECT c_nationkey, count(*) AS segments, CAST(sum(n) AS BIGINT) AS n FROM (SELECT c_nationkey, c_mktsegment, count(*) AS n FROM customer GROUP BY ALL) GROUP BY ALL", "customer")(lambda d: d.groupBy("c_nationkey", "c_mktsegment").agg(rows_n()).groupBy("c_nationkey").agg(F.count(F.lit(1)).alias("segments"), F.sum("n").alias("n")))
op("having", "SELECT o_custkey, count(*) AS n FROM orders GROUP BY ALL HAVING count(*) > 10", "orders")(lambda d: d.groupBy("o_custkey").agg(rows_n()).where("n > 10"))
op("conditional_sum", "SELECT count(*) FILTER (WHERE l_tax > 0.04) AS high, CAST(sum(CASE WHEN l_discount = 0 THEN 1 ELSE 0 END) AS BIGINT) AS full_price FROM lineitem", "lineitem")(lambda d: d.agg(F.count_if(F.col("l_tax") > 0.04).alias("high"), F.sum(F.when(F.col("l_discount") == 0, 1).otherwise(0)).alias("full_price")))


@register("op_decimal_sum", "SELECT CAST(sum(CAST(l_partkey AS HUGEINT) * l_partkey) AS BIGINT) AS s FROM lineitem")
def op_decimal_sum(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A sum that 64 bits do not hold stays a decimal."""
    key = F.col("l_partkey").cast("decimal(19,0)")
    total = sources.load(spark, sf_dir, "lineitem").agg(F.sum((key * key).cast("decimal(38,0)")).alias("s")).first()["s"]
    if total is not None and total >= 1 << 63:
        return spark.createDataFrame([(total,)], "s decimal(38,0)")
    return spark.createDataFrame([(total if total is None else int(total),)], "s long")


op("pivot", "SELECT user_id, count(*) FILTER (WHERE event_type = 'click') AS click, count(*) FILTER (WHERE event_type = 'view') AS view FROM events WHERE event_type IN ('click', 'view') GROUP BY user_id", "events")(lambda d: d.where(F.col("event_type").isin("click", "view")).groupBy("user_id").pivot("event_type", ["click", "view"]).agg(rows_n()).na.fill(0))
op("max_by", "SELECT n_regionkey, max_by(n_name, n_nationkey) AS last FROM nation GROUP BY ALL", "nation")(lambda d: d.groupBy("n_regionkey").agg(F.max_by("n_name", "n_nationkey").alias("last")))
_BY_CUST = "OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey)"
op("ranking", f"SELECT o_orderkey, CAST(row_number() {_BY_CUST} AS BIGINT) AS rn, CAST(dense_rank() {_BY_CUST} AS BIGINT) AS dr, CAST(ntile(3) {_BY_CUST} AS BIGINT) AS t FROM orders", "orders")(lambda d: d.select("o_orderkey", *(f.over(Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")).cast("long").alias(a) for f, a in ((F.row_number(), "rn"), (F.dense_rank(), "dr"), (F.ntile(3), "t")))))
_BY_USER = "OVER (PARTITION BY user_id ORDER BY ts, event_id)"
op("analytic", f"SELECT event_id, lag(event_type) {_BY_USER} AS before, lead(event_type) {_BY_USER} AS after FROM events", "events")(lambda d: d.select("event_id", F.lag("event_type").over(Window.partitionBy("user_id").orderBy("ts", "event_id")).alias("before"), F.lead("event_type").over(Window.partitionBy("user_id").orderBy("ts", "event_id")).alias("after")))
op("running_sum", "SELECT o_orderkey, CAST(sum(1) OVER (PARTITION BY o_custkey ORDER BY o_orderkey ROWS UNBOUNDED PRECEDING) AS BIGINT) AS upto FROM orders", "orders")(lambda d: operators.running_sum(d.withColumn("one", F.lit(1)), ["o_custkey"], ["o_orderkey"], "one", "upto").select("o_orderkey", "upto"))
op("range_frame", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch(ts) RANGE BETWEEN 86400 PRECEDING AND CURRENT ROW) AS day FROM events", "events")(lambda d: d.withColumn("s", F.unix_micros(F.col("ts").cast("timestamp")) / 1e6).select("event_id", F.count(F.lit(1)).over(Window.partitionBy("user_id").orderBy("s").rangeBetween(-86400, 0)).alias("day")))
op("group_window", "SELECT p_partkey, count(*) OVER (PARTITION BY p_brand) AS n FROM part", "part")(lambda d: d.select("p_partkey", F.count(F.lit(1)).over(Window.partitionBy("p_brand")).alias("n")))
op("sort_limit", "SELECT p_partkey, p_retailprice FROM part ORDER BY p_retailprice DESC, p_partkey LIMIT 10 OFFSET 5", "part")(lambda d: d.select("p_partkey", "p_retailprice").orderBy(F.desc("p_retailprice"), "p_partkey").offset(5).limit(10))
op("top_per_group", "SELECT p_brand, p_partkey FROM (SELECT p_brand, p_partkey, row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey) AS k FROM part) WHERE k <= 3", "part")(lambda d: operators.top_per_group(d, ["p_brand"], [F.desc("p_retailprice"), "p_partkey"], 3).select("p_brand", "p_partkey"))
op("union_distinct", "SELECT c_nationkey AS k FROM customer UNION SELECT c_nationkey + 1 FROM customer", "customer")(lambda d: d.select(F.col("c_nationkey").alias("k")).union(d.select((F.col("c_nationkey") + 1).alias("k"))).distinct())
op("intersect_except", "(SELECT c_nationkey AS k FROM customer WHERE c_custkey < 500) INTERSECT (SELECT c_nationkey FROM customer WHERE c_custkey >= 500) EXCEPT (SELECT CAST(3 AS INTEGER))", "customer")(lambda d: d.where("c_custkey < 500").select(F.col("c_nationkey").alias("k")).intersect(d.where("c_custkey >= 500").select("c_nationkey")).subtract(d.sparkSession.range(3, 4).select(F.col("id").cast("int"))))
op("strings", "SELECT c_custkey, lower(trim(c_mktsegment)) || '-' || substr(c_name, 1, 4) AS s, CAST(length(c_name) AS BIGINT) AS n, CAST(levenshtein(c_mktsegment, 'BUILDING') AS BIGINT) AS d FROM customer", "customer")(lambda d: d.select("c_custkey", F.concat_ws("-", F.lower(F.trim("c_mktsegment")), F.substring("c_name", 1, 4)).alias("s"), F.length("c_name").cast("long").alias("n"), F.levenshtein("c_mktsegment", F.lit("BUILDING")).cast("long").alias("d")))
op("dates", "SELECT o_orderkey, date_trunc('month', o_orderdate) AS m, CAST(month(o_orderdate) AS BIGINT) AS k FROM orders", "orders")(lambda d: d.select("o_orderkey", F.date_trunc("month", "o_orderdate").alias("m"), F.month("o_orderdate").cast("long").alias("k")))
op("math", "SELECT p_partkey, round(ln(p_retailprice), 6) AS l, round(sqrt(p_size), 6) AS r, sign(p_size - 25) AS s FROM part", "part")(lambda d: d.select("p_partkey", F.round(F.ln("p_retailprice"), 6).alias("l"), F.round(F.sqrt("p_size"), 6).alias("r"), F.signum(F.col("p_size") - 25).cast("int").alias("s")))
op("bits", "SELECT p_partkey, CAST(p_partkey & 12 AS BIGINT) AS a, CAST(p_partkey | 3 AS BIGINT) AS o, CAST(bit_count(p_partkey) AS BIGINT) AS c FROM part", "part")(lambda d: d.select("p_partkey", F.col("p_partkey").bitwiseAND(F.lit(12)).alias("a"), F.col("p_partkey").bitwiseOR(F.lit(3)).alias("o"), F.bit_count("p_partkey").cast("long").alias("c")))
op("arrays", "SELECT n_nationkey, array_to_string(list_sort([n_name, 'x', CAST(n_regionkey AS VARCHAR)]), ',') AS s, list_contains([1, 2], n_regionkey) AS has FROM nation", "nation")(lambda d: d.select("n_nationkey", F.array_join(F.array_sort(F.array(F.col("n_name"), F.lit("x"), F.col("n_regionkey").cast("string"))), ",").alias("s"), F.array_contains(F.array(F.lit(1), F.lit(2)), F.col("n_regionkey")).alias("has")))
op("explode", "SELECT vec_id, CAST(count(*) AS BIGINT) AS n FROM (SELECT vec_id, unnest(embedding) AS x FROM embeddings) GROUP BY ALL", "embeddings")(lambda d: d.select("vec_id", F.explode("embedding").alias("x")).groupBy("vec_id").agg(rows_n()))
op("maps", "SELECT r_regionkey, r_name AS v FROM region", "region")(lambda d: d.select("r_regionkey", F.create_map("r_regionkey", "r_name").alias("m")).select("r_regionkey", F.explode(F.map_entries("m")).alias("e")).select("r_regionkey", F.col("e.value").alias("v")))
op("conditional", "SELECT c_custkey, CASE WHEN c_acctbal < 0 THEN 'debt' ELSE coalesce(nullif(c_mktsegment, 'BUILDING'), 'none') END AS k, greatest(c_nationkey, 10) AS g FROM customer", "customer")(lambda d: d.select("c_custkey", F.when(F.col("c_acctbal") < 0, "debt").otherwise(F.coalesce(F.nullif(F.col("c_mktsegment"), F.lit("BUILDING")), F.lit("none"))).alias("k"), F.greatest("c_nationkey", F.lit(10)).alias("g")))
op("hash", "SELECT n_nationkey, sha256(n_name) AS s FROM nation", "nation")(lambda d: d.select("n_nationkey", F.sha2("n_name", 256).alias("s")))
op("json", None, "events")(lambda d: d.select("event_id", F.schema_of_json(F.lit('{"a":1}')).alias("s"), F.to_json(F.from_json("props", "map<string,string>")).alias("j")))
op("row_sample", None, "lineitem")(lambda d: sources.row_sample(d, ["l_orderkey", "l_linenumber"], 10))
op("col_prefix", "SELECT l_orderkey, l_partkey, l_suppkey FROM lineitem", "lineitem")(lambda d: sources.col_prefix(d, 3))
op("mask_names", "SELECT n_nationkey, CASE n_nationkey % 4 WHEN 0 THEN '' WHEN 1 THEN 'a' WHEN 2 THEN 'b' ELSE 'a,b' END AS s FROM nation", "nation")(lambda d: d.select("n_nationkey", mask_names(["a", "b"])(F.col("n_nationkey").cast("long") % 4).alias("s")))
op("udaf_pairs", f"SELECT {_pairs_sql(['n_regionkey'], 'nation')} AS pairs", "nation")(lambda d: d.agg(agreeing_pairs("n_regionkey").alias("pairs")))


@register("op_udtf_subsets", "SELECT CAST(x AS BIGINT) AS part FROM range(1, 11) r(x) WHERE (x & 11) = x AND x <> 11")
def op_udtf_subsets(spark: SparkSession, sf_dir: str) -> DataFrame:
    return subsets(spark, 11)


def two(name: str, sql: str | None, a: str, b: str):
    def add(f: Callable[[DataFrame, DataFrame], DataFrame]) -> None:
        register(f"op_{name}", sql)(lambda spark, sf_dir: f(sources.load(spark, sf_dir, a), sources.load(spark, sf_dir, b)))

    return add


two("inner_join", "SELECT o_orderkey, c_mktsegment FROM orders JOIN customer ON o_custkey = c_custkey", "orders", "customer")(lambda o, c: o.join(c, o.o_custkey == c.c_custkey).select("o_orderkey", "c_mktsegment"))
two("broadcast_join", "SELECT c_custkey, n_name FROM customer JOIN nation ON c_nationkey = n_nationkey", "customer", "nation")(lambda c, n: c.join(F.broadcast(n), c.c_nationkey == n.n_nationkey).select("c_custkey", "n_name"))
two("left_semi", "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders)", "customer", "orders")(lambda c, o: c.join(o, c.c_custkey == o.o_custkey, "left_semi").select("c_custkey"))
two("left_anti", "SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders)", "customer", "orders")(lambda c, o: c.join(o, c.c_custkey == o.o_custkey, "left_anti").select("c_custkey"))
two("full_outer", "SELECT n_nationkey, s_suppkey FROM nation FULL JOIN supplier ON n_nationkey = s_nationkey", "nation", "supplier")(lambda n, s: n.join(s, n.n_nationkey == s.s_nationkey, "full_outer").select("n_nationkey", "s_suppkey"))
two("theta_join", "SELECT count(*) AS n FROM nation a JOIN nation b ON a.n_nationkey < b.n_nationkey", "nation", "nation")(lambda a, b: a.select(F.col("n_nationkey").alias("x")).join(b.select(F.col("n_nationkey").alias("y")), F.col("x") < F.col("y")).agg(rows_n()))
two("group_self_join", "SELECT a.n_nationkey AS x, b.n_nationkey AS y FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey", "nation", "nation")(lambda a, b: a.select("n_regionkey", F.col("n_nationkey").alias("x")).join(b.select("n_regionkey", F.col("n_nationkey").alias("y")), "n_regionkey").where("x < y").select("x", "y"))
two("cross", "SELECT a.r_regionkey AS x, b.r_regionkey AS y FROM region a, region b", "region", "region")(lambda a, b: a.select(F.col("r_regionkey").alias("x")).crossJoin(b.select(F.col("r_regionkey").alias("y"))))
two("as_of", "SELECT a.event_id, max(b.ts) AS last FROM events a LEFT JOIN events b ON a.user_id = b.user_id AND b.event_type = 'purchase' AND b.ts <= a.ts GROUP BY a.event_id", "events", "events")(lambda a, b: operators.as_of_join(a.select("event_id", "user_id", "ts"), b.where("event_type = 'purchase'").select("user_id", F.col("ts").alias("rt")), ["user_id"], "ts", "rt", ["rt"]).select("event_id", F.col("asof_rt").alias("last")))
two("interval_join", "SELECT a.event_id, b.user_id AS other FROM events a JOIN (SELECT user_id, min(ts) AS s, min(ts) + INTERVAL 6 HOUR AS e FROM events GROUP BY user_id) b ON a.ts >= b.s AND a.ts < b.e", "events", "events")(lambda a, b: operators.interval_join(a.select("event_id", "ts"), "ts", b.groupBy(F.col("user_id").alias("other")).agg(F.min("ts").alias("s")).withColumn("e", F.col("s") + F.expr("INTERVAL 6 HOURS")), "s", "e", 3600).select("event_id", "other"))
two("stream_static", "SELECT event_id, c_mktsegment FROM events JOIN customer ON user_id = c_custkey", "events", "customer")(lambda e, c: e.join(c, e.user_id == c.c_custkey).select("event_id", "c_mktsegment"))
two("agree_mask", f"SELECT x, y, mask FROM (SELECT a.n_nationkey AS x, b.n_nationkey AS y, CAST(CASE WHEN a.n_regionkey = b.n_regionkey AND a.n_regionkey <> 0 THEN 1 ELSE 0 END AS BIGINT) AS mask FROM nation a JOIN nation b ON a.n_nationkey < b.n_nationkey)", "nation", "nation")(lambda a, b: a.alias("a").join(b.alias("b"), F.col("a.n_nationkey") < F.col("b.n_nationkey")).select(F.col("a.n_nationkey").alias("x"), F.col("b.n_nationkey").alias("y"), agree_mask([F.col("a.n_regionkey")], [F.col("b.n_regionkey")]).alias("mask")))


@register("op_round_trip", "SELECT CAST(n_nationkey AS INTEGER) AS n_nationkey, n_name, CAST(n_regionkey AS INTEGER) AS n_regionkey FROM nation")
def op_round_trip(spark: SparkSession, sf_dir: str) -> DataFrame:
    """nation through CSV, JSON and ORC, with its schema given."""
    df, at = sources.load(spark, sf_dir, "nation"), _scratch(spark)
    for fmt in ("csv", "json", "orc"):
        sources.write(df, f"{at}/{fmt}", fmt)
        df = sources.load_any(spark, f"{at}/{fmt}", fmt, "n_nationkey int, n_name string, n_regionkey int")
    return df


@register("op_sql_source", "SELECT r_regionkey, r_name FROM region WHERE r_regionkey > 1")
def op_sql_source(spark: SparkSession, sf_dir: str) -> DataFrame:
    sources.load(spark, sf_dir, "region").createOrReplaceTempView("depmine_region")
    return sources.from_sql(spark, "SELECT r_regionkey, r_name FROM depmine_region WHERE r_regionkey > 1")


register("find_keys_orders", mine_sql_text("orders", "0", "0", ("aucc",)))(_mining("orders", "main", e_max="0", kinds={"aucc"}))
register("find_keys_conversations", mine_sql_text("conversations", "0", "0", ("aucc",)))(_mining("conversations", "main", e_max="0", kinds={"aucc"}))
