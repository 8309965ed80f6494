"""N-gram Jaccard self-join with adaptive multi-match prefixes (operator 7).

A document is the set of its shingles.  All sets are ordered by one global
order, rarest shingle first, by counts over all documents in a table of fixed
size (so the order is an estimate, but the same for every document).  Two sets of n1
and n2 shingles with a Jaccard similarity of ``num/den`` or more have an overlap
of o = ceil(num * (n1 + n2) / (num + den)) at least, so for every l their first
n1 - o + l and n2 - o + l shingles share l or more.  A document's prefix has to
serve for its smallest possible partner; each prefix shingle carries the size of
the largest partner that it can still count for, so a shingle late in the prefix
meets much smaller sets only.  Each document lengthens its prefix, by the l that
its size allows and its estimated number of candidates asks for; a pair has to
share as many counting shingles as the smaller l of the two before it is
verified.

Identical sets are one node.  Prefix shingles are dealt to buckets in packed
form; those that only one set has end there.  Groups of at most FEW sets give
their pairs at once.  Larger groups - copies by the thousand - give linear
numbers of pairs (to a leader) in rounds: verified links merge sets
into components, and only groups that still span several components go on.
A shingle that the counter table shows to be crowded is dealt to several buckets
by set; its parts are one group again in the rounds, where joins and cells of at
most CELL members a side, not single tasks, hold it.
Pairs across components that are left after ``rounds`` rounds are all verified,
so no link between components is missed; links within a component are not
needed.  Verification intersects the whole sets.

Defined cases: null or blank text has no shingles and is linked with nothing;
a text with fewer words than a shingle is one shingle of all its words; repeated
rows are identical sets; a table without rows gives no rows.  A null doc_id is
no number to name a component by and comes after all others: rows without
doc_id take part in links by their texts like all rows, a component has the
smallest doc_id that is not null, and one of such rows alone has component_id
null.  ``representatives`` keeps, of a component of such rows alone, those of
one text's set, the least set key; of other components the rows of the smallest
doc_id; and every row without shingles.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from depmine.llm import text as tx
from depmine.llm.components import components
from depmine.llm.frames import partitions, raw_text, written
from depmine.llm.repeats import even_labels

U = np.uint64
BITS = 18  # of the counter table


def shingle_sets(texts: list[bytes], size: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingle hashes of each text, ascending; where each text's begin (with the end)."""
    w = tx.Words(texts, lower=True)
    n, first = len(w), w.first
    p = tx.Prefix(w.hash)
    at = np.flatnonzero(tx.within(first, n, size))
    h = p.of(at, at + size)
    doc = w.doc()[at]
    short = np.flatnonzero((w.counts() > 0) & (w.counts() < size))
    if len(short):
        h = np.concatenate((h, p.of(first[short], first[short + 1]) + (first[short + 1] - first[short]).astype(U)))
        doc = np.concatenate((doc, short))
    order = np.lexsort((h, doc))
    h, doc = h[order], doc[order]
    new = np.ones(len(h), dtype=bool)
    new[1:] = (h[1:] != h[:-1]) | (doc[1:] != doc[:-1])
    return h[new], np.searchsorted(doc[new], np.arange(len(texts) + 1))


def set_keys(h: np.ndarray, first: np.ndarray) -> np.ndarray:
    """One 63-bit key for each set, the same for equal sets."""
    total = np.zeros(len(h) + 1, dtype=U)
    np.cumsum(tx.mix(h + tx._C2), dtype=U, out=total[1:])
    return (tx.mix(total[first[1:]] - total[first[:-1]] + np.diff(first).astype(U)) >> U(1)).astype(np.int64)


INFO = "doc_id long, hash long, n_shingles long, key long, slice int, counts binary"
SLICES = 64


def _slices(batches: Iterator[pa.RecordBatch], rows: int = 512) -> Iterator[list[bytes]]:
    """The texts of batches, some at a time: a batch may be many megabytes."""
    for batch in batches:
        column = batch.column("text")
        for at in range(0, len(column), rows):
            yield column.slice(at, rows).to_pylist()


def _text_hash() -> Column:
    return F.xxhash64(F.coalesce(F.col("text").cast("binary"), F.lit(b"")))


def census(docs: DataFrame, size: int) -> DataFrame:
    """doc_id, n_shingles, key of every document, and the text's hash where it has no doc_id; and each task's counts of shingles in the counter table, in slices."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = np.zeros(1 << BITS, dtype=np.int64)
        names = [c.split()[0] for c in INFO.split(", ")]
        for batch in batches:
            texts = batch.column("text").to_pylist()
            n, keys = np.zeros(len(texts), np.int64), np.zeros(len(texts), np.int64)
            for a, b in tx.chunks(texts):
                h, first = shingle_sets(texts[a:b], size)
                n[a:b], keys[a:b] = np.diff(first), set_keys(h, first)
                counts += np.bincount((h >> U(64 - BITS)).astype(np.int64), minlength=1 << BITS)
            none = [None] * len(texts)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("hash"), pa.array(n), pa.array(keys), pa.array(none, pa.int32()), pa.array(none, pa.binary())], names=names)
        tx.relax()
        none = [None] * SLICES
        parts = [c.astype(np.uint32).tobytes() for c in np.split(counts, SLICES)]
        yield pa.RecordBatch.from_arrays([*[pa.array(none, pa.int64())] * 4, pa.array(range(SLICES), pa.int32()), pa.array(parts, pa.binary())], names=names)

    src = raw_text(docs)
    return src.select("doc_id", "text", F.when(F.col("doc_id").isNull(), _text_hash()).alias("hash")).mapInArrow(run, INFO)


def counter_table(info: DataFrame) -> np.ndarray:
    """The counters of all tasks added up: 2**BITS numbers whatever the input."""

    def add(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros((1 << BITS) // SLICES, dtype=np.int64)
        for batch in batches:
            for c in batch.column("counts").to_pylist():
                total += np.frombuffer(c, dtype=np.uint32)
        yield pa.RecordBatch.from_arrays([pa.array([key[0].as_py()], pa.int32()), pa.array([total.tobytes()], pa.binary())], names=["slice", "counts"])

    rows = info.where(F.col("slice").isNotNull()).select("slice", "counts").groupBy("slice").applyInArrow(add, "slice int, counts binary").collect()
    out = np.zeros((SLICES, (1 << BITS) // SLICES), dtype=np.int64)
    for r in rows:
        out[r["slice"]] = np.frombuffer(r["counts"], dtype=np.int64)
    return out.ravel()


def prefixes(h: np.ndarray, first: np.ndarray, counts: np.ndarray, num: int, den: int, limit: float, most: int) -> tuple[np.ndarray, ...]:
    """Prefix shingles of all sets; of each the set and the largest partner it counts for; l of each set."""
    n = np.diff(first)
    doc = np.repeat(np.arange(len(n)), n)
    often = counts[(h >> U(64 - BITS)).astype(np.int64)]
    order = np.lexsort((h, often, doc))
    h, often = h[order], often[order]
    noise = float(counts.mean())
    candidates = np.zeros(len(h) + 1)
    np.cumsum(np.maximum(often - 2 * noise, 0), out=candidates[1:])
    overlap = -(-n * num // den)
    ell = np.maximum(1, np.minimum(1 + n // 64, 3))
    for step in range(1, most):
        reach = np.minimum(n - overlap + step, n)
        cost = candidates[first[:-1] + reach] - candidates[first[:-1]]
        ell = np.where((ell == step) & (cost > limit * 4 ** (step - 1)), step + 1, ell)
    ell = np.minimum(ell, np.maximum(overlap, 1))
    at = np.arange(len(h)) - np.repeat(first[:-1], n) + 1
    # the pair's overlap may be n - at + l at most: num * (n + partner) <= (num + den) * (n - at + l)
    partner = ((num + den) * (n[doc] - at + ell[doc]) - num * n[doc]) // num
    take = partner * den >= num * n[doc]
    return h[take], doc[take], partner[take], ell


def _pack(bucket: np.ndarray, h: np.ndarray, key: np.ndarray, size: np.ndarray, ell: np.ndarray, partner: np.ndarray, labels: list[int]) -> pa.RecordBatch:
    """Items by bucket; in each the sets with their counts, then the shingles and partner sizes."""
    order = np.lexsort((key, bucket))
    bucket, h, key, size, ell, partner = (x[order] for x in (bucket, h, key, size, ell, partner))
    at = np.searchsorted(bucket, np.arange(len(labels) + 1))
    out = []
    for i, label in enumerate(labels):
        a, b = at[i], at[i + 1]
        if a < b:
            k = key[a:b]
            new = np.flatnonzero(np.concatenate(([True], k[1:] != k[:-1])))
            count = np.diff(np.append(new, b - a)).astype(np.uint32)
            out.append((label, b"".join([np.uint32(len(new)).tobytes(), k[new].tobytes(), size[a:b][new].astype(np.uint32).tobytes(), ell[a:b][new].astype(np.uint8).tobytes(), count.tobytes(), h[a:b].tobytes(), partner[a:b].astype(np.uint32).tobytes()])))
    return pa.RecordBatch.from_arrays([pa.array([x[0] for x in out], pa.int32()), pa.array([x[1] for x in out], pa.binary())], names=["bucket", "items"])


def _unpack(raw: bytes) -> tuple[np.ndarray, ...]:
    n = int(np.frombuffer(raw, np.uint32, 1)[0])
    at = 4
    parts = []
    for kind in (np.int64, np.uint32, np.uint8, np.uint32):
        parts.append(np.frombuffer(raw, kind, n, at))
        at += n * np.dtype(kind).itemsize
    key, size, ell, count = parts
    number = np.repeat(np.arange(n), count)
    h = np.frombuffer(raw, U, len(number), at)
    partner = np.frombuffer(raw, np.uint32, len(number), at + 8 * len(number))
    return key[number], size[number].astype(np.int64), ell[number].astype(np.int64), h, partner.astype(np.int64)


CANDIDATES = "a long, b long, shared int, needed int, members binary"
FEW = 8
CROWD = 4096  # occurrences beyond the table's noise from which a shingle's sets are split
CELL = 512


def _parts(h: np.ndarray, counts: np.ndarray, crowd: int) -> np.ndarray:
    """Into how many parts the sets of each shingle are split: the same for all sets of a shingle."""
    beyond = counts[(h >> U(64 - BITS)).astype(np.int64)] - int(2 * counts.mean())
    return 1 + np.maximum(beyond, 0) // crowd


def _groups(raws: list[bytes], counts: np.ndarray, crowd: int) -> tuple[np.ndarray, ...]:
    """Sets that share a shingle and can be partners of some other, and all of split shingles: key, size, l, largest partner; group beginnings, sizes, shingles and which are split."""
    parts = [_unpack(r) for r in raws]
    key, size, ell, h, partner = (np.concatenate([p[j] for p in parts]) for j in range(5))
    order = np.lexsort((key, size, h))
    key, size, ell, h, partner = (x[order] for x in (key, size, ell, h, partner))
    new = np.ones(len(h), dtype=bool)
    new[1:] = (h[1:] != h[:-1]) | (key[1:] != key[:-1])
    split = _parts(h, counts, crowd) > 1
    while True:
        key, size, ell, h, partner, split = (x[new] for x in (key, size, ell, h, partner, split))
        at = np.flatnonzero(np.concatenate(([True], h[1:] != h[:-1]))) if len(h) else np.zeros(0, np.int64)
        m = np.diff(np.append(at, len(h)))
        # the smallest of a group is its first; the largest partner of any bounds the sizes
        new = (partner >= np.repeat(size[at], m)) & (size <= np.repeat(np.maximum.reduceat(partner, at), m)) & np.repeat(m > 1, m) | split if len(h) else np.zeros(0, bool)
        if new.all():
            return key, size, ell, partner, at, m, h[at], split[at]


def _pair_rows(a: np.ndarray, b: np.ndarray, need: np.ndarray, times: np.ndarray) -> tuple[np.ndarray, ...]:
    """Distinct pairs a < b, what they need, and how often they occur."""
    low, high = np.minimum(a, b), np.maximum(a, b)
    order = np.lexsort((high, low))
    low, high, need, times = low[order], high[order], need[order], times[order]
    new = np.flatnonzero(np.concatenate(([True], (low[1:] != low[:-1]) | (high[1:] != high[:-1])))) if len(low) else np.zeros(0, np.int64)
    return low[new], high[new], need[new], np.add.reduceat(times, new) if len(new) else times[:0]


def candidates(docs: DataFrame, counts: np.ndarray, size: int, num: int, den: int, limit: float = 64.0, most: int = 4, flush: int = 1 << 18) -> DataFrame:
    """Pairs of sets in small groups with the number of prefix shingles they share there; members of larger groups, and with ``needed`` 0 how often a set (a) has a leader (b) there.

    Members of a part of a split shingle come with the shingle (a).  A larger group's leader is the member with room for the largest partners: its own rare shingles are fewest, so it lies in the middle.
    """
    spark = docs.sparkSession
    n = partitions(spark)
    labels = even_labels(spark, 2 * n, n)
    few_sets, crowd = FEW, CROWD
    sent = spark.sparkContext.broadcast(counts)

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []
        seen = np.zeros(0, np.int64)
        total = 0

        def packed() -> pa.RecordBatch:
            h, key, sizes, ell, partner = (np.concatenate([x[j] for x in held]) for j in range(5))
            salt = key % _parts(h, sent.value, crowd)
            at = np.where(salt > 0, tx.mix(h + tx.mix(salt.astype(U))), h)
            return _pack((at % U(len(labels))).astype(np.int64), h, key, sizes, ell, partner, labels)

        for texts in _slices(batches):
            for a, b in tx.chunks(texts):
                h, first = shingle_sets(texts[a:b], size)
                keys, n_of = set_keys(h, first), np.diff(first)
                fresh = np.zeros(len(keys), dtype=bool)
                fresh[np.unique(keys, return_index=True)[1]] = True
                fresh &= ~np.isin(keys, seen)
                seen = np.concatenate((seen, keys[fresh]))
                p, owner, partner, ell = prefixes(h, first, sent.value, num, den, limit, most)
                keep = fresh[owner]
                p, owner, partner = p[keep], owner[keep], partner[keep]
                held.append((p, keys[owner], n_of[owner], ell[owner], partner))
                total += len(p)
                if total >= flush:
                    yield packed()
                    held, seen, total = [], np.zeros(0, np.int64), 0
                    tx.relax()
        if total:
            yield packed()
        held = []
        tx.relax()

    def meet(key: tuple[pa.Scalar, ...], table: pa.Table) -> pa.Table:
        k, size_, ell, partner, at, m, shingle, split = _groups(table.column("items").to_pylist(), sent.value, crowd)
        tx.relax()
        none_yet = np.zeros(0, np.int64)
        low, high, shared, need = none_yet, none_yet, none_yet, none_yet
        few_here = (m <= few_sets) & ~split
        for width in np.unique(m[few_here]).tolist():
            i, j = np.triu_indices(width, 1)
            g = at[few_here & (m == width)]
            for c in range(0, len(g), 1 + 500_000 // len(i)):
                x, y = (g[c : c + 1 + 500_000 // len(i), None] + i).ravel(), (g[c : c + 1 + 500_000 // len(i), None] + j).ravel()
                ok = (size_[x] <= partner[y]) & (size_[y] <= partner[x])
                x, y = x[ok], y[ok]
                few = _pair_rows(k[x], k[y], np.minimum(ell[x], ell[y]), np.ones(len(x), np.int64))
                low, high, need, shared = _pair_rows(*(np.concatenate(z) for z in zip((low, high, need, shared), few, strict=True)))
        big: dict[tuple[int | None, bytes], int] = {}
        follower, leader = [none_yet], [none_yet]
        for s, width, name in zip(at[~few_here].tolist(), m[~few_here].tolist(), [int(x) if part else None for x, part in zip((shingle[~few_here] >> U(1)), split[~few_here], strict=True)], strict=True):
            raw = k[s : s + width].tobytes() + size_[s : s + width].tobytes() + ell[s : s + width].tobytes() + partner[s : s + width].tobytes()
            big[name, raw] = big.get((name, raw), 0) + 1
            top = s + int((partner[s : s + width] / size_[s : s + width]).argmax())
            ok = s + np.flatnonzero((size_[s : s + width] <= partner[top]) & (size_[top] <= partner[s : s + width]) & (k[s : s + width] != k[top]))
            follower.append(k[ok])
            leader.append(np.full(len(ok), k[top]))
        star, votes = np.unique(np.stack([np.concatenate(follower), np.concatenate(leader)]), axis=1, return_counts=True)
        low, high = np.concatenate((low, star[0])), np.concatenate((high, star[1]))
        shared, need = np.concatenate((shared, votes)), np.concatenate((need, np.zeros(len(votes), np.int64)))
        none = [None] * len(big)
        return pa.table(
            {
                "a": pa.concat_arrays([pa.array(low), pa.array([name for name, _ in big], pa.int64())]),
                "b": pa.concat_arrays([pa.array(high), pa.array(none, pa.int64())]),
                "shared": pa.concat_arrays([pa.array(shared.astype(np.int32)), pa.array(list(big.values()), pa.int32())]),
                "needed": pa.concat_arrays([pa.array(need.astype(np.int32)), pa.array(none, pa.int32())]),
                "members": pa.concat_arrays([pa.nulls(len(low), pa.binary()), pa.array([raw for _, raw in big], pa.binary())]),
            }
        )

    return raw_text(docs).mapInArrow(deal, "bucket int, items binary").groupBy("bucket").applyInArrow(meet, CANDIDATES)


def _lists(groups: DataFrame) -> DataFrame:
    """id of the group, shared, and one row for each member: key, n, ell, partner."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for raw, shared, name in zip(*(batch.column(c).to_pylist() for c in ("members", "shared", "a")), strict=True):
                x = np.frombuffer(raw, np.int64).reshape(4, -1)
                code = name if name is not None else int(tx.mix(np.array([np.bitwise_xor.reduce(tx.mix(x[0].astype(U) + tx.mix(x[3].astype(U)))) + U(shared)], dtype=U))[0] >> U(1))
                yield pa.RecordBatch.from_arrays([pa.array(np.full(x.shape[1], code)), pa.array(np.full(x.shape[1], shared, np.int32)), *(pa.array(r) for r in x)], names=["id", "shared", "key", "n", "ell", "partner"])

    return groups.select("members", "shared", "a").mapInArrow(run, "id long, shared int, key long, n long, ell long, partner long")


def _best_leaders(votes: DataFrame, turn: int) -> DataFrame:
    """Each set (key) with the leader of most votes: distinct pairs a < b."""
    total = votes.groupBy("key", "leader").agg(F.sum("votes").alias("votes"))
    best = total.groupBy("key").agg(F.max_by("leader", F.struct("votes", F.xxhash64(F.lit(turn), F.col("leader")))).alias("leader"))
    return best.select(F.least("key", "leader").alias("a"), F.greatest("key", "leader").alias("b")).distinct()


def _star_pairs(lists: DataFrame, turn: int) -> DataFrame:
    """Each set with a leader of its groups, any by ``turn``, from another component."""
    leaders = lists.groupBy("id").agg(F.min_by(F.struct("key", "n", "label", "partner"), F.xxhash64(F.lit(turn), F.col("key"))).alias("l"))
    rows = lists.join(leaders, "id").where((F.col("label") != F.col("l.label")) & (F.col("n") <= F.col("l.partner")) & (F.col("l.n") <= F.col("partner")))
    return _best_leaders(rows.select("key", F.col("l.key").alias("leader"), F.col("shared").alias("votes")), turn)


def verified(pairs: DataFrame, sets: DataFrame, num: int, den: int, few_pairs: int = 500_000) -> DataFrame:
    """The pairs (a, b) whose sets are similar enough.

    Up to ``few_pairs`` pairs (16 bytes each, counted before) are broadcast to pick the sets that are needed before anything is shuffled.
    """
    x, y = sets.select(F.col("key").alias("a"), F.col("items").alias("x")), sets.select(F.col("key").alias("b"), F.col("items").alias("y"))
    common = F.size(F.array_intersect("x", "y"))
    if pairs.limit(few_pairs + 1).count() <= few_pairs:
        left, right = x.join(F.broadcast(pairs.select("a", "b")), "a"), y.join(F.broadcast(pairs.select("b").distinct()), "b", "left_semi")
    else:
        left, right = pairs.select("a", "b").join(x, "a"), y
    return left.join(right, "b").where(common * (num + den) >= (F.size("x") + F.size("y")) * num).select("a", "b")


def _across(lists: DataFrame, rest: DataFrame) -> DataFrame:
    """Pairs a < b of members of one group that lie in different components, with enough shared shingles; ``rest``: a, b, shared, needed of pairs that small groups have.

    What a member meets in a group - members of larger key, other components -
    travels as packed rows, and its rows from all groups are counted
    together, so pairs become rows only once they qualify.

    A group is met in cells of two blocks of about CELL members.  Members of its most frequent component do not
    meet each other, so rows grow with the members outside it times the group's blocks.
    """
    spans = lists.groupBy("id", "label").agg(F.count(F.lit(1)).alias("c")).groupBy("id").agg(F.max_by("label", F.struct("c", "label")).alias("main"), F.max("c").alias("inside"), F.sum("c").alias("c"))
    outer = (F.col("label") != F.col("main")).cast("int")
    blocks = [F.ceil(c / CELL).cast("int") for c in (F.col("inside"), F.col("c") - F.col("inside"))]
    rows = lists.join(spans, "id").select(*lists.columns, outer.alias("outer"), blocks[0].alias("b0"), blocks[1].alias("b1"))
    own_block = F.pmod(F.xxhash64("key"), F.when(F.col("outer") == 1, F.col("b1")).otherwise(F.col("b0"))).cast("int")
    rows = rows.withColumn("block", own_block)
    # cells of a main block and an outer one, and of two outer ones
    with_main = F.transform(F.sequence(F.lit(0), F.col("b0") - 1), lambda i: F.struct(F.lit(0).alias("kind"), i.alias("lo"), F.col("block").alias("hi")))
    with_outer = F.transform(F.sequence(F.lit(0), F.col("b1") - 1), lambda i: F.struct(F.lit(1).alias("kind"), F.least(i, "block").alias("lo"), F.greatest(i, "block").alias("hi")))
    from_main = F.transform(F.sequence(F.lit(0), F.col("b1") - 1), lambda i: F.struct(F.lit(0).alias("kind"), F.col("block").alias("lo"), i.alias("hi")))
    cells = rows.withColumn("cell", F.explode(F.when(F.col("outer") == 1, F.concat(with_main, with_outer)).otherwise(from_main)))
    # dealt anew: Spark would take the rows as they lie by id, a whole group in one task
    cells = cells.select("id", "cell.kind", "cell.lo", "cell.hi", "shared", "key", "n", "ell", "partner", "label", F.when(F.col("cell.kind") == 0, F.col("outer")).otherwise(F.col("block")).alias("side")).repartition("id", "kind", "lo", "hi")

    def meet(key: tuple[pa.Scalar, ...], table: pa.Table) -> pa.Table:
        k, n, ell, partner, label, side = (table.column(c).to_numpy() for c in ("key", "n", "ell", "partner", "label", "side"))
        shared = table.column("shared")[0].as_py()
        within = key[1].as_py() == 1 and key[2].as_py() == key[3].as_py()
        out = []
        for i in range(len(k)):
            ok = (label != label[i]) & (n <= partner[i]) & (n[i] <= partner) & (k > k[i]) & (within | (side != side[i]))
            if ok.any():
                out.append((int(k[i]), np.stack([k[ok], np.minimum(ell[ok], ell[i]), np.full(ok.sum(), shared)]).tobytes()))
        return pa.table({"x": pa.array([o[0] for o in out], pa.int64()), "met": pa.array([o[1] for o in out], pa.binary())})

    def count(key: tuple[pa.Scalar, ...], table: pa.Table) -> pa.Table:
        x = key[0].as_py()
        k, need, shared = np.concatenate([np.frombuffer(m, np.int64).reshape(3, -1) for m in table.column("met").to_pylist()], axis=1)
        other, number = np.unique(k, return_inverse=True)
        total = np.bincount(number, weights=shared)
        least = np.full(len(other), 1 << 30)
        np.minimum.at(least, number, need)
        other = other[total >= least]
        return pa.table({"a": np.minimum(other, x), "b": np.maximum(other, x)})

    def single(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = np.stack([batch.column(c).to_numpy().astype(np.int64) for c in ("b", "needed", "shared")], axis=1)
            yield pa.RecordBatch.from_arrays([batch.column("a"), pa.array([r.tobytes() for r in rows], pa.binary())], names=["x", "met"])

    met = cells.groupBy("id", "kind", "lo", "hi").applyInArrow(meet, "x long, met binary")
    own = rest.join(met.select(F.col("x").alias("a")).distinct(), "a", "left_semi").mapInArrow(single, "x long, met binary")
    return met.union(own).groupBy("x").applyInArrow(count, "a long, b long").distinct()


MAP_BITS = 24


def _perhaps(src: DataFrame, wanted: DataFrame) -> DataFrame:
    """Rows of src with a wanted doc_id, and some others that share a place of the bitmap.

    The bitmap is broadcast: 2**(MAP_BITS - 6) rows of 16 bytes at most, whatever the input.  The more is wanted, the more others pass.
    """
    place = F.pmod(F.xxhash64("doc_id"), F.lit(1 << MAP_BITS)).alias("place")
    bits = wanted.select(place).groupBy(F.expr("shiftright(place, 6)").alias("word")).agg(F.expr("bit_or(shiftleft(1L, cast(place & 63 as int)))").alias("bits"))
    rows = src.where("doc_id is not null").select("*", place)
    return rows.join(F.broadcast(bits), F.expr("shiftright(place, 6) = word")).where("(shiftright(bits, cast(place & 63 as int)) & 1) = 1").select(*src.columns)


def whole_sets(docs: DataFrame, wanted: DataFrame, size: int) -> DataFrame:
    """key and items (shingle hashes) of the documents in ``wanted`` (doc_id, key); repeated rows give their set again, which verifies the same pairs again.

    A set that only rows without doc_id have (doc_id null in ``wanted``) is found by its key among the sets of those rows, and comes once.
    """
    src = raw_text(docs)
    # grows with the corpus, so it is never broadcast: one plan for every size
    rows = _perhaps(src, wanted).join(wanted.withColumnRenamed("doc_id", "w_doc").hint("merge"), F.col("doc_id") == F.col("w_doc")).select("doc_id", "text", "key")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = batch.column("text").to_pylist()
            key = batch.column("key").to_numpy() if "key" in batch.schema.names else None
            for a, b in tx.chunks(texts):
                h, first = shingle_sets(texts[a:b], size)
                keys = set_keys(h, first)
                own = keys == key[a:b] if key is not None else np.diff(first) > 0  # doc_id may be repeated with another text
                items = pa.ListArray.from_arrays(pa.array(first.astype(np.int32)), pa.array(h.view(np.int64)))
                yield pa.RecordBatch.from_arrays([pa.array(keys), items], names=["key", "items"]).filter(pa.array(own))
            del texts
            tx.relax()

    schema = "key long, items array<long>"
    bare = src.where("doc_id is null").mapInArrow(run, schema).join(wanted.where("doc_id is null").select("key"), "key", "left_semi")
    return rows.mapInArrow(run, schema).union(bare.groupBy("key").agg(F.any_value("items").alias("items")))


def grouped(docs: DataFrame, size: int = 5, num: int = 3, den: int = 4, rounds: int = 2) -> DataFrame:
    """doc_id, hash (of the text, where doc_id is null), n_shingles, key, head (the least key of the component), component_id of every document."""
    docs = docs.select("doc_id", "text")
    info = written(census(docs, size), "info")
    rows = info.where(F.col("slice").isNull()).select("doc_id", "hash", "n_shingles", "key")
    classes = rows.where("n_shingles > 0").groupBy("key").agg(F.min("doc_id").alias("node"))
    found = written(candidates(docs, counter_table(info), size, num, den), "candidates")

    small = found.where(F.col("members").isNull() & (F.col("needed") > 0)).groupBy("a", "b").agg(F.sum("shared").alias("shared"), F.min("needed").alias("needed"))
    enough = F.col("shared") >= F.col("needed")
    lists = written(_lists(found.where(F.col("members").isNotNull())), "lists")
    first = small.where(enough).select("a", "b").union(_best_leaders(found.where("needed = 0").select(F.col("a").alias("key"), F.col("b").alias("leader"), F.col("shared").alias("votes")), 0)).distinct()
    pairs = written(first, "pairs")
    keys = pairs.select(F.col("a").alias("key")).union(pairs.select(F.col("b").alias("key"))).union(lists.select("key")).distinct()
    wanted = written(classes.join(keys, "key").select(F.col("node").alias("doc_id"), "key"), "wanted")
    sets = written(whole_sets(docs, wanted, size), "sets")
    links = written(verified(pairs, sets, num, den), "links")

    def labels(all_links: DataFrame) -> DataFrame:
        return written(components(all_links.select(F.col("a").alias("u"), F.col("b").alias("v"))), "labels")

    by_key = labels(links)
    for turn in range(1, rounds + 1):
        named = lists.join(by_key.select(F.col("node").alias("key"), F.col("component").alias("label")), "key", "left").withColumn("label", F.coalesce("label", "key"))
        spread = named.groupBy("id").agg(F.min("label").alias("lo"), F.max("label").alias("hi")).where("lo != hi").select("id")
        lists = written(named.join(spread, "id", "left_semi"), "lists")
        if lists.isEmpty():
            break
        if turn < rounds:
            more = _star_pairs(lists, turn)
        else:  # all that is left, across components
            more = _across(lists, small.where(~enough).select("a", "b", F.col("shared").cast("int").alias("shared"), "needed"))
        more = written(more.join(pairs, ["a", "b"], "left_anti"), "pairs")
        new = written(verified(more, sets, num, den), "links")
        pairs = pairs.union(more)
        lists = lists.drop("label")
        if not new.isEmpty():
            links = links.union(new)
            by_key = labels(links)

    named = classes.join(by_key.withColumnRenamed("node", "key"), "key", "left")
    least = named.where(F.col("component").isNotNull()).groupBy("component").agg(F.min("node").alias("least"))
    final = written(named.join(least, "component", "left").select("key", F.coalesce("component", "key").alias("head"), F.coalesce("least", "node").alias("least")), "classes")
    out = rows.alias("r").join(final.alias("f"), (F.col("r.key") == F.col("f.key")) & (F.col("r.n_shingles") > 0), "left")
    return out.select("r.doc_id", "r.hash", "r.n_shingles", "r.key", "f.head", F.coalesce("f.least", "r.doc_id").alias("component_id"))


def linked(docs: DataFrame, **options) -> DataFrame:
    """doc_id, n_shingles, component_id of every document."""
    return grouped(docs, **options).select("doc_id", "n_shingles", "component_id")


def representatives(docs: DataFrame, **options) -> DataFrame:
    """The rows of docs without the near-duplicates of a document of smaller doc_id; of rows with one doc_id all stay or go.

    Rows without doc_id come back by their text's hash. Of those that only have each other, one stays: of the head's set, the
    least by a hash of the whole row; partial aggregation keeps groups of copies out of single tasks.
    """
    found = grouped(docs, **options)
    src = docs.select(F.col("doc_id").cast("long").alias("number"), F.when(F.col("doc_id").isNull(), _text_hash()).alias("hash"), F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("row"))
    kept = found.where("component_id = doc_id").select(F.col("doc_id").alias("number")).distinct()
    out = src.join(kept, "number", "left_semi").select("row.*")
    lone = found.where("doc_id is null and (n_shingles = 0 or component_id is null and key = head)").select("hash", F.when(F.col("n_shingles") > 0, F.col("key")).alias("key")).distinct()
    bare = src.where("number is null").join(lone, "hash")
    one = bare.where("key is not null").groupBy("key").agg(F.min_by("row", F.xxhash64(F.to_json("row"))).alias("row"))
    return out.union(bare.where("key is null").select("row.*")).union(one.select("row.*"))
