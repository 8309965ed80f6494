"""URL rules through a Bloom filter cascade (operator 8), native DataFrame functions only.

A rule is a host and a path beginning, as ``example.com/en/``; it fits its host
and all subdomains.  A url's candidate keys are every suffix of its host's
labels joined with every beginning of its path that ends in ``/`` (and, for
rules whose path does not end in ``/``, the beginnings of the rules' own path
lengths).  All candidate keys of the corpus are the key universe; which of them
are listed is answered by alternating Bloom filters: level 0 encodes the listed
keys, level 1 the universe's unlisted keys that pass level 0, level 2 the
listed keys that pass level 1, and so on until a level lets nothing wrong pass.
For every key of the universe the first level that denies it tells its class,
so membership is exact and no join is needed.

Each level is one array of 64-bit words, folded into a single literal.  Level 0
lets about as many keys pass wrongly as are listed: its false positive rate is
the listed keys' share of the universe (estimated in one pass over all keys),
so its size grows with the logarithm of the universe only, and the later levels,
at one half, shrink with each step.  At most ``most`` keys go into one cascade;
longer rule lists are cut into several, and a key is listed if one of them says so.

Defined cases: a null url or one without ``://`` has empty host and path, no
rule and the verdict ``allow``; of several fitting rules the longest wins;
repeated rows are judged each; an empty table gives no rows.
"""

from __future__ import annotations

import json
import math
from dataclasses import dataclass
from functools import reduce
from operator import or_

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from depmine.llm.frames import written

UPPER, LOW = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def host_path(url: Column) -> tuple[Column, Column]:
    """Host (A-Z lower-cased) and path of a url."""
    at = F.instr(url, "://")
    rest = F.when(at > 0, F.substring(url, at + 3, F.length(url))).otherwise(F.lit(""))
    rest = F.coalesce(rest, F.lit(""))
    host = F.regexp_extract(rest, r"(?s)\A([^/?#]*)", 1)
    path = F.regexp_extract(rest, r"(?s)\A[^/?#]*([^?#]*)", 1)
    return F.translate(host, UPPER, LOW), path


def candidates(host: Column, path: Column, depths: list[int], others: list[int]) -> Column:
    """Keys that a rule fitting (host, path) can have: host suffixes times path beginnings.

    ``depths``: numbers of slashes that the rules' paths ending in a slash have; ``others``: the lengths of the other rules' paths.
    """
    labels = F.split(host, r"\.", -1)
    suffixes = F.transform(F.sequence(F.lit(1), F.size(labels)), lambda i: F.array_join(F.slice(labels, i, F.size(labels)), "."))
    slashes = F.length(path) - F.length(F.replace(path, F.lit("/"), F.lit("")))
    starts = [F.when(slashes >= d, F.concat(F.substring_index(path, "/", d), F.lit("/"))) for d in depths]
    starts += [F.when(F.length(path) >= n, F.substring(path, 1, n)) for n in others]
    begins = F.filter(F.array(*starts), lambda p: p.isNotNull())
    return F.flatten(F.transform(suffixes, lambda s: F.transform(begins, lambda p: F.concat(s, p))))


@dataclass
class Level:
    words: list[int]
    bits: int
    probes: int
    seed: int

    def places(self, key: Column) -> Column:
        """The key's bits, by one hash: its halves are start and step."""
        x = F.xxhash64(F.lit(self.seed), key)
        start, step = F.call_function("shiftrightunsigned", x, F.lit(32)), x.bitwiseAND(F.lit(0xFFFFFFFF)).bitwiseOR(F.lit(1))
        return F.array(*(F.pmod(start + step * p, F.lit(self.bits)) for p in range(self.probes)))

    def may_hold(self, key: Column) -> Column:
        """Whether all of the key's bits are set."""
        words = F.split(F.lit(",".join(map(str, self.words))), ",").cast("array<long>")
        word = lambda at: F.get(words, F.shiftright(at, 6).cast("int"))
        return F.forall(self.places(key), lambda at: F.call_function("shiftrightunsigned", word(at), (at % 64).cast("int")).bitwiseAND(F.lit(1)) == 1)


@dataclass
class Cascade:
    levels: list[Level]

    def listed(self, key: Column) -> Column:
        """Exact for keys of the universe: the first level that denies the key decides."""
        answer = F.lit(len(self.levels) % 2 == 1)
        for i, level in reversed(list(enumerate(self.levels))):
            answer = F.when(~level.may_hold(key), F.lit(i % 2 == 1)).otherwise(answer)
        return answer


def _level(keys: DataFrame, count: int, rate: float, seed: int, least_bits: float = 0) -> Level:
    """One filter over the keys (column ``key``), its words made by grouped bit_or: at most as many rows as words reach the driver."""
    probes = max(1, round(-math.log2(rate)))
    bits = max(2, math.ceil(count * max(least_bits, probes / math.log(2))))
    out = Level([0] * (-(-bits // 64)), bits, probes, seed)
    bit = keys.select(F.explode(out.places(F.col("key"))).alias("bit"))
    rows = bit.groupBy(F.shiftright("bit", 6).alias("word")).agg(F.bit_or(F.call_function("shiftleft", F.expr("1L"), (F.col("bit") % 64).cast("int"))).alias("value")).collect()
    for r in rows:
        out.words[r["word"]] = r["value"]
    return out


def cascade(spark: SparkSession, listed: list[str], universe: DataFrame, rate: float | None = None, least_bits: float = 0, most: int = 200_000) -> Cascade:
    """Filters that tell the listed keys from all other keys of ``universe`` (column ``key``); ``rate`` is that of level 0, by default from the sizes."""
    if not listed:
        return Cascade([])
    if len(listed) > most:
        raise ValueError(f"{len(listed)} listed keys; one cascade holds at most {most}")
    if rate is None:
        keys = universe.agg(F.approx_count_distinct("key")).first()[0]
        rate = min(0.5, max(2.0**-40, len(listed) / max(1, keys)))
    own = spark.range(1).select(F.explode(F.from_json(F.lit(json.dumps(listed)), "array<string>")).alias("key"))
    levels = [_level(own, len(listed), rate, 0, least_bits)]
    members, outside = own, written(universe.where(levels[0].may_hold(F.col("key"))).distinct().where(~F.col("key").isin(listed)), "passed")
    while True:
        side = outside if len(levels) % 2 else members
        wrong = side.count()
        if wrong == 0:
            return Cascade(levels)
        if wrong > 8 * most:
            raise ValueError(f"{wrong} keys pass level {len(levels) - 1} wrongly: lower the rate")
        levels.append(_level(side, wrong, 0.5, len(levels), 2))
        if len(levels) % 2:
            outside = outside.where(levels[-1].may_hold(F.col("key")))
        else:
            members = members.where(levels[-1].may_hold(F.col("key")))


def judge(pages: DataFrame, rules: dict[str, str], default: str = "allow", most: int = 200_000, **options) -> DataFrame:
    """page_id, host, path, rule and verdict of every url; ``rules``: host and path beginning -> verdict, any number of them."""
    paths = [r[r.index("/") :] if "/" in r else "" for r in rules]
    depths = sorted({p.count("/") for p in paths if p.endswith("/")})
    others = sorted({len(p) for p in paths if not p.endswith("/")})
    host, path = host_path(F.col("url"))
    parts = pages.select("page_id", host.alias("host"), path.alias("path"))
    keys = candidates(F.col("host"), F.col("path"), depths, others)
    universe, names = parts.select(F.explode(keys).alias("key")), list(rules)
    found = [cascade(pages.sparkSession, names[at : at + most], universe, most=most, **options) for at in range(0, len(names), most)]
    fitting = F.filter(keys, lambda k: reduce(or_, (c.listed(k) for c in found), F.lit(False)))
    longest = F.aggregate(fitting, F.lit(None).cast("string"), lambda best, k: F.when(best.isNull() | (F.length(k) > F.length(best)), k).otherwise(best))
    judged = parts.withColumn("rule", longest)
    verdict = F.lit(default)
    for v in sorted(set(rules.values()) - {default}):
        verdict = F.when(F.col("rule").isin([r for r in names if rules[r] == v]), F.lit(v)).otherwise(verdict)
    return judged.withColumn("verdict", verdict)
