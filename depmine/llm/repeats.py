"""Exact repeats of a fixed length across a corpus, by prefix-free parsing.

Text is a sequence of units (bytes or words).  A *trigger* begins wherever the
rolling hash in the middle of a short context is the least of that context;
whether a place is a trigger depends on that context alone, so equal text is cut
alike wherever it stands, and no phrase (from a trigger to the end of the next
trigger's context) begins another one.  Every window of ``width`` units that
holds a trigger belongs to its first trigger, at a distance from it that the
window's content decides; windows without one stand alone.

The windows of one trigger, by distance, form *entries*.  All windows of an
entry hold its *core*; the entry's *context* is all text that its windows cover.
Cores are the dictionary, contexts the parse:

1. Every block of documents sends its distinct (core, context) pairs, as packed
   64-bit hashes, to buckets by core.  A bucket puts them into order, so equal
   cores stand together and equal contexts within them.  Where two entries share
   their context, all of their windows repeat; where a core has one context
   only, none of its windows occurs elsewhere.  These two cases decide nearly
   all windows at the cost of one row item for each trigger.
2. Entries of cores that have several contexts - the borders of repeats - are
   opened into single windows, which meet by hash in the same way.
3. Each block marks its repeated windows.

The order within a bucket is that of the hashes instead of the alphabet's: equal
windows stand together in both, and only that is used.  A block sends one item
for each distinct pair however often it occurs, so a passage shared by all
documents costs one item a block.  Texts are shuffled once, into blocks that are
ranges of doc_id (so that the order of blocks is the order of occurrences); the
three steps read the same exchange.

``policy``: ``first`` keeps the first occurrence of each window and marks the
others, ``all`` marks every occurrence of windows that occur twice or more.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from depmine.llm import text as tx
from depmine.llm.frames import partitions

U = np.uint64


@dataclass(frozen=True)
class Parse:
    """width of a repeat; gram and reach of the trigger's rolling hash; distances that share an entry."""

    width: int
    gram: int
    reach: int
    spread: int

    @property
    def context(self) -> int:
        return 2 * self.reach + self.gram

    @property
    def far(self) -> int:
        """Largest distance of a window from its trigger."""
        return self.width - self.context


@dataclass
class Units:
    """A chunk's units, hashed, and the unit range of each document."""

    values: np.ndarray
    low: np.ndarray
    high: np.ndarray


def _sliding_min(x: np.ndarray, width: int) -> np.ndarray:
    size = 1
    while size * 2 <= width:
        x = np.minimum(x[:-size], x[size:])
        size *= 2
    return x if size == width else np.minimum(x[: len(x) - (width - size)], x[width - size :])


def triggers(values: np.ndarray, p: Parse) -> np.ndarray:
    """Where trigger contexts begin, document borders aside."""
    if len(values) < p.context:
        return np.zeros(0, np.int64)
    g = tx.grams(values, p.gram)
    side = _sliding_min(g, p.reach)
    m = len(g) - 2 * p.reach
    middle = g[p.reach : p.reach + m]
    return np.flatnonzero((middle < side[:m]) & (middle <= side[p.reach + 1 : p.reach + 1 + m]))


@dataclass
class Entries:
    """Windows that begin in [first, last], by chunk place; hashes of core and context."""

    first: np.ndarray
    last: np.ndarray
    core: np.ndarray
    context: np.ndarray


def entries(u: Units, prefix: tx.Prefix, p: Parse) -> Entries:
    """All windows of the chunk, each in one entry, in order of place."""
    n = len(u.values)
    at = triggers(u.values, p)
    doc = np.searchsorted(u.low, at, side="right") - 1
    # empty documents share their beginning with the next one; the last such has the units
    keep = at + p.context <= u.high[doc]
    at, doc = at[keep], doc[keep]
    before = np.full(len(at), -1, dtype=np.int64)
    before[1:] = at[:-1]
    low = np.maximum(np.maximum(before + 1, u.low[doc]), at - p.far)
    high = np.minimum(at, u.high[doc] - p.width)
    firsts, lasts, cores, contexts = [], [], [], []
    for q in range(p.far // p.spread + 1):
        top = at - p.spread * q
        a, b = np.maximum(low, top - p.spread + 1), np.minimum(high, top)
        some = b >= a
        a, b, t, top = a[some], b[some], at[some], top[some]
        core = prefix.of(top, top - p.spread + 1 + p.width) + U(q)
        cores.append(tx.mix(core * tx._C1))
        contexts.append(tx.mix(prefix.of(a, b + p.width) + (b - a).astype(U) * tx._C2 + (t - a).astype(U) * tx._C3))
        firsts.append(a)
        lasts.append(b)
    # windows that see no trigger
    alone = np.zeros(n + 1, dtype=np.int32)
    wide = u.high - u.low >= p.width
    np.add.at(alone, u.low[wide], 1)
    np.add.at(alone, u.high[wide] - p.width + 1, -1)
    for a, b in zip(firsts, lasts, strict=True):
        np.add.at(alone, a, -1)
        np.add.at(alone, b + 1, 1)
    single = np.flatnonzero(np.cumsum(alone[:n]) > 0)
    h = prefix.of(single, single + p.width)
    a, b = np.concatenate([*firsts, single]), np.concatenate([*lasts, single])
    order = np.argsort(a, kind="stable")
    return Entries(a[order], b[order], np.concatenate([*cores, h])[order], np.concatenate([*contexts, h])[order])


# --- blocks -----------------------------------------------------------------


@dataclass(frozen=True)
class Layout:
    """Blocks are ranges of doc_id; labels tell blocks and buckets to hash partitions evenly."""

    bounds: tuple[int, ...]
    labels: tuple[int, ...]
    buckets: int

    def of(self, label: int) -> int:
        return label % len(self.labels)


def even_labels(spark: SparkSession, count: int, over: int) -> list[int]:
    """Labels, the i-th equal to i modulo count, that hash partitioning deals evenly to ``over`` partitions."""
    found: dict[int, int] = {}
    tries = 1
    while len(found) < count:
        tries *= 4
        rows = spark.range(count * tries * 8).select(F.col("id").cast("int").alias("label")).where(F.pmod(F.hash("label"), F.lit(over)) == (F.col("label") % count) % over)
        for r in rows.groupBy((F.col("label") % count).alias("i")).agg(F.min("label").alias("label")).collect():
            found[r["i"]] = r["label"]
    return [found[i] for i in range(count)]


def layout(docs: DataFrame, block_bytes: int = 24 << 20) -> Layout:
    """Block borders from quantiles of doc_id; as many blocks as partitions, more where texts need them."""
    spark = docs.sparkSession
    n = partitions(spark)
    total = docs.select(F.sum(F.octet_length("text")).alias("b")).first()["b"] or 0
    count = n * max(1, math.ceil(total / (n * block_bytes)))
    shares = [(i + 1) / count for i in range(count - 1)]
    bounds = docs.select(F.percentile_approx(F.col("doc_id"), F.lit(shares).cast("array<double>"), F.lit(max(10_000, 20 * count))).alias("q")).first()["q"] if shares else []
    return Layout(tuple(bounds or ()), tuple(even_labels(spark, count, n)), n)


def blocks(docs: DataFrame, at: Layout) -> DataFrame:
    """docs (doc_id, text as bytes, more) with their block label, shuffled once by it."""
    bounds, labels = np.array(at.bounds, dtype=np.int64), np.array(at.labels, dtype=np.int32)

    @F.pandas_udf("int")
    def label(doc_id: pd.Series) -> pd.Series:
        known = doc_id.to_numpy(dtype=np.int64)
        return pd.Series(labels[np.searchsorted(bounds, known, side="left")])

    return docs.withColumn("block", label(F.coalesce(F.col("doc_id"), F.lit(-(1 << 63)).cast("long")))).repartition(partitions(docs.sparkSession), "block")


class Block:
    """The documents of one block in order, parsed chunk by chunk."""

    def __init__(self, table: pa.Table, units: Callable[[list[bytes]], Units], p: Parse):
        ids, texts = table.column("doc_id").to_pylist(), table.column("text").to_pylist()
        self.order = sorted(range(len(ids)), key=lambda i: (ids[i] is not None, ids[i], texts[i]))
        self.ids, self.texts = [ids[i] for i in self.order], [texts[i] for i in self.order]
        self.make, self.p = units, p
        self.ranges = list(tx.chunks(self.texts))
        found = []
        for u in self.units():
            e = entries(u, tx.Prefix(u.values), p)
            found.append((e.first.astype(np.int32), e.last.astype(np.int32), e.core, e.context) if len(u.values) < 1 << 31 else (e.first, e.last, e.core, e.context))
        self.starts = np.cumsum([0, *(len(f[0]) for f in found)])
        self.first, self.last, self.core, self.context = (np.concatenate([f[j] for f in found]) if found else np.zeros(0, U if j > 1 else np.int32) for j in range(4))

    def units(self) -> Iterator[Units]:
        """Each chunk's units, made anew: only entries are held."""
        for a, b in self.ranges:
            yield self.make(self.texts[a:b])

    def windows(self, i: int, which: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Entry numbers and starts of the windows of chunk i's entries where ``which`` (by entry of the block) holds."""
        own = np.flatnonzero(which[self.starts[i] : self.starts[i + 1]]) + self.starts[i]
        first = self.first[own].astype(np.int64)
        size = self.last[own] - first + 1
        return np.repeat(own, size), np.repeat(first - np.cumsum(size) + size, size) + np.arange(size.sum())


@dataclass
class Distinct:
    """The distinct keys of a block, dealt to buckets."""

    number: np.ndarray  # of each item: its distinct key
    first: np.ndarray  # whether the item is the first of its key
    many: np.ndarray  # of each distinct key: whether it has several items
    deal: np.ndarray  # distinct keys by bucket, in order of their first items
    at: np.ndarray  # where each bucket begins in deal

    @staticmethod
    def of(key: np.ndarray, bucket_of: np.ndarray, buckets: int) -> Distinct:
        _, at, number, count = np.unique(key, return_index=True, return_inverse=True, return_counts=True)
        first = np.zeros(len(key), dtype=bool)
        first[at] = True
        bucket = (bucket_of[at] % U(buckets)).astype(np.int64)
        deal = np.lexsort((at, bucket))
        return Distinct(number, first, count > 1, deal, np.searchsorted(bucket[deal], np.arange(buckets + 1)))


def _pair_key(b: Block) -> np.ndarray:
    return tx.mix(b.core * tx._C2 + b.context)


def _rows(label: int, buckets: list[int], parts: Iterator[bytes]) -> pa.Table:
    kept = [(label, b, x) for b, x in zip(buckets, parts, strict=True) if x]
    return pa.table({"block": pa.array([k[0] for k in kept], pa.int32()), "bucket": pa.array([k[1] for k in kept], pa.int32()), "payload": pa.array([k[2] for k in kept], pa.binary())})


ROWS = "block int, bucket int, payload binary"


def _marked(values: np.ndarray, mark: np.ndarray) -> np.ndarray:
    """Values whose lowest bit is the mark."""
    return (values & ~U(1)) | mark.astype(U)


def _returned(flags: pa.Table, kind: int, d: Distinct, bucket_number: dict[int, int], planes: int) -> np.ndarray:
    """Bit planes that the buckets sent back, by distinct key."""
    out = np.zeros((planes, len(d.deal)), dtype=bool)
    kinds, buckets, payloads = (flags.column(c).to_pylist() for c in ("kind", "bucket", "payload"))
    for k, b, x in zip(kinds, buckets, payloads, strict=True):
        if k == kind:
            i = bucket_number[b]
            own = d.deal[d.at[i] : d.at[i + 1]]
            bits = np.frombuffer(x, dtype=np.uint8).reshape(planes, -1)
            for j in range(planes):
                out[j, own] = np.unpackbits(bits[j], count=len(own)).astype(bool)
    return out


def _opened(b: Block, opened: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Windows of the opened entries: entry number, start (chunk place), hash."""
    numbers, starts, hashes = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)], [np.zeros(0, U)]
    for i, u in enumerate(b.units()):
        number, at = b.windows(i, opened)
        if len(at):
            prefix = tx.Prefix(u.values)
            numbers.append(number)
            starts.append(at)
            hashes.append(prefix.of(at, at + b.p.width))
    return np.concatenate(numbers), np.concatenate(starts), np.concatenate(hashes)


def marked_repeats(
    docs: DataFrame,
    units: Callable[[list[bytes]], Units],
    p: Parse,
    policy: str,
    finish: Callable[[list, list[bytes], Units, np.ndarray], pa.RecordBatch],
    schema: str,
) -> DataFrame:
    """Rows that ``finish(ids, texts, units, starts)`` makes of each chunk of documents, where starts are the marked windows' beginnings.

    docs: doc_id and text (bytes, not null).  Everything else is as in the module's description.
    """
    spark = docs.sparkSession
    at = layout(docs)
    dealt = blocks(docs, at)
    bucket_labels = list(even_labels(spark, at.buckets, at.buckets))
    bucket_number = {label: i for i, label in enumerate(bucket_labels)}
    every = policy == "all"

    def parse(key: tuple[pa.Scalar, ...], table: pa.Table) -> pa.Table:
        b = Block(table, units, p)
        d = Distinct.of(_pair_key(b), b.core, at.buckets)
        first = np.flatnonzero(d.first)
        where = np.empty(len(first), dtype=np.int64)
        where[d.number[first]] = first

        def parts() -> Iterator[bytes]:
            for i in range(at.buckets):
                own = d.deal[d.at[i] : d.at[i + 1]]
                yield b.core[where[own]].tobytes() + _marked(b.context[where[own]], d.many[own]).tobytes()

        return _rows(key[0].as_py(), bucket_labels, parts())

    def dictionary(key: tuple[pa.Scalar, ...], table: pa.Table) -> pa.Table:
        tx.relax()
        rows = sorted(zip(table.column("block").to_pylist(), table.column("payload").to_pylist(), strict=True), key=lambda r: at.of(r[0]))
        both = [np.frombuffer(x, dtype=U).reshape(2, -1) for _, x in rows]
        core, context = (np.concatenate([x[j] for x in both]) for j in (0, 1))
        many, context = (context & U(1)).astype(bool), context >> U(1)
        order = np.lexsort((context, core))
        core, context, many = core[order], context[order], many[order]
        new_core = np.ones(len(core), dtype=bool)
        new_core[1:] = core[1:] != core[:-1]
        new_pair = new_core.copy()
        new_pair[1:] |= context[1:] != context[:-1]
        pair = np.cumsum(new_pair) - 1
        group = np.cumsum(new_core) - 1
        contexts = np.bincount(group[new_pair])[group] > 1
        repeated = (np.bincount(pair) > 1)[pair]
        if every:
            has_many = np.zeros(pair[-1] + 1, dtype=bool)
            has_many[pair[many]] = True
            repeated |= has_many[pair]
        else:
            repeated &= ~new_pair
        planes = np.zeros((2, len(order)), dtype=bool)
        planes[0, order], planes[1, order] = repeated, contexts & new_pair
        return _back(key, rows, [x.shape[1] for x in both], planes)

    def _back(key, rows, sizes, planes) -> pa.Table:
        ends = np.cumsum([0, *sizes])
        out = [np.packbits(planes[:, a:b], axis=1).tobytes() for a, b in zip(ends[:-1], ends[1:], strict=True)]
        return pa.table({"block": pa.array([r[0] for r in rows], pa.int32()), "bucket": pa.array([key[0].as_py()] * len(rows), pa.int32()), "payload": pa.array(out, pa.binary())})

    def state(key, table: pa.Table, flags: pa.Table):
        b = Block(table, units, p)
        d = Distinct.of(_pair_key(b), b.core, at.buckets)
        repeated, opened = _returned(flags, 1, d, bucket_number, 2)
        marked = repeated[d.number] | (d.many[d.number] if every else ~d.first)
        number, start, h = _opened(b, opened[d.number] & d.first)
        return b, marked, number, start, h, Distinct.of(h, h, at.buckets)

    def open_windows(key: tuple[pa.Scalar, ...], table: pa.Table, flags: pa.Table) -> pa.Table:
        if not table.num_rows:
            return _rows(0, [], iter(()))
        _, _, _, _, h, d = state(key, table, flags)
        first = np.flatnonzero(d.first)
        value = np.empty(len(first), dtype=U)
        value[d.number[first]] = h[first]
        return _rows(key[0].as_py(), bucket_labels, (_marked(value[own], d.many[own]).tobytes() for own in (d.deal[d.at[i] : d.at[i + 1]] for i in range(at.buckets))))

    def window_order(key: tuple[pa.Scalar, ...], table: pa.Table) -> pa.Table:
        tx.relax()
        rows = sorted(zip(table.column("block").to_pylist(), table.column("payload").to_pylist(), strict=True), key=lambda r: at.of(r[0]))
        each = [np.frombuffer(x, dtype=U) for _, x in rows]
        h = np.concatenate(each)
        many, h = (h & U(1)).astype(bool), h >> U(1)
        _, first, number, count = np.unique(h, return_index=True, return_inverse=True, return_counts=True)
        repeated = count[number] > 1
        if every:
            has_many = np.zeros(len(first), dtype=bool)
            has_many[number[many]] = True
            repeated |= has_many[number]
        else:
            repeated[first] = False
        return _back(key, rows, [len(x) for x in each], repeated[None, :])

    def mark(key, table: pa.Table, flags: pa.Table) -> pa.Table | None:
        if not table.num_rows:
            return None
        tx.relax()
        b, marked, number, start, h, d = state(key, table, flags)
        (repeated,) = _returned(flags, 2, d, bucket_number, 1)
        again = repeated[d.number] | (d.many[d.number] if every else ~d.first)
        number, start = number[again], start[again]
        out = []
        for i, ((lo, hi), u) in enumerate(zip(b.ranges, b.units(), strict=True)):
            _, whole = b.windows(i, marked)
            single = start[(number >= b.starts[i]) & (number < b.starts[i + 1])]
            out.append(finish(b.ids[lo:hi], b.texts[lo:hi], u, np.unique(np.concatenate([whole, single]))))
        return pa.Table.from_batches(out)

    def group_flags(kind: int, rows: DataFrame) -> DataFrame:
        return rows.select("block", F.lit(kind).alias("kind"), "bucket", "payload")

    def finished(key: tuple[pa.Scalar, ...], table: pa.Table, flags: pa.Table) -> pa.Table:
        found = mark(key, table, flags)
        return found if found is not None else pa.table({c.split()[0]: pa.array([], type=_ARROW[c.split()[1]]) for c in schema.split(", ")})

    by_block = dealt.groupBy("block")
    one = group_flags(1, by_block.applyInArrow(parse, ROWS).groupBy("bucket").applyInArrow(dictionary, ROWS))
    opened = by_block.cogroup(one.groupBy("block")).applyInArrow(open_windows, ROWS)
    two = group_flags(2, opened.groupBy("bucket").applyInArrow(window_order, ROWS))
    return by_block.cogroup(one.unionByName(two).groupBy("block")).applyInArrow(finished, schema)


_ARROW = {"long": pa.int64(), "string": pa.string(), "binary": pa.binary(), "int": pa.int32()}
