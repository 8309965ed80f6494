"""Quality rules with adaptive thresholds (operator 5).

Each document's measures are taken once (``measure``), as integers.  The fixed
base rules need only those.  The adaptive rules compare ratios (symbols per
word, repeated lines per line, repeated words per word, characters per word)
with thresholds that follow the corpus: for each language and source, a
mergeable quantile sketch of each ratio - counts in logarithmic buckets, so a
quantile has a bounded relative error, merging is addition, and the result does
not depend on the order of merging - gives quartiles, and a document fails when
it lies beyond ``median + fence * max(quartile range, floor)``, with a fence and
a floor for each ratio.  A source's limit is never above its language's, and
that of null language never above the corpus's, so a group full of junk cannot
raise its own; a language's limit is its own, as languages differ.  The thresholds
of a group with fewer than ``least`` documents are those of its language, or,
if that has fewer as well, of the whole corpus, however small: every document
that passes the base rules is judged.

Defined cases: null text has no words and fails the base rules; null language
or source form groups of their own; repeated rows count each time; a table
without rows gives no rows; further columns of the input are ignored by
``judge`` and kept by ``accepted``.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from depmine.llm import text as tx
from depmine.llm.frames import raw_text, written

#: Characters counted as symbols (fixed values of the contract).
SYMBOLS = b"#*$%&|<>"
_SYMBOL = np.zeros(256, dtype=bool)
_SYMBOL[list(SYMBOLS)] = True

MEASURES = ("n_words", "word_chars", "n_symbols", "n_lines", "n_dup_lines", "n_repeat_words")

#: ratio: (numerator, denominator, absolute floor of the quartile range, fence)
RATIOS = {
    "symbols": ("n_symbols", "n_words", 0.02, 5.0),
    "dup_lines": ("n_dup_lines", "n_lines", 0.05, 7.0),
    "repeats": ("n_repeat_words", "n_words", 0.05, 6.0),
    "length": ("word_chars", "n_words", 0.25, 6.0),
}


def measured(texts: list[bytes]) -> np.ndarray:
    """The MEASURES of each text, as rows."""
    out = np.zeros((len(texts), len(MEASURES)), dtype=np.int64)
    for a, b in tx.chunks(texts):
        w = tx.Words(texts[a:b])
        word_byte = ~tx.SPACE[w.buf]
        out[a:b, 0] = w.counts()
        out[a:b, 1] = w.per_doc(word_byte & ((w.buf & 0xC0) != 0x80))
        out[a:b, 2] = w.per_doc(_SYMBOL[w.buf])
        # lines: every document ends in a newline here
        stop = np.flatnonzero(w.buf == 10)
        start = np.concatenate(([0], stop[:-1] + 1))
        busy = np.searchsorted(w.start, stop) > np.searchsorted(w.start, start)
        start, stop = start[busy], stop[busy]
        doc = np.searchsorted(w.at, start, side="right") - 1
        key = tx.mix(w.prefix.of(start, stop) + doc.astype(np.uint64) * tx._C1)
        distinct, number = np.unique(key, return_index=True, return_inverse=True)[1:]
        lines = np.bincount(doc, minlength=b - a)
        out[a:b, 3] = lines
        out[a:b, 4] = lines - np.bincount(doc[distinct], minlength=b - a)
        again = np.flatnonzero(distinct[number] != np.arange(len(key)))
        size, like = (stop - start)[again], distinct[number[again]]
        alike = size == (stop - start)[like]
        alike[alike] = tx.same_bytes(w.buf, start[again][alike], w.buf, start[like][alike], size[alike])
        for d in np.unique(doc[again][~alike]).tolist():  # lines that only share a hash
            own = [line for line in texts[a + d].split(b"\n") if line.strip(b" \t\n\x0b\x0c\r")]
            out[a + d, 4] = len(own) - len(set(own))
        # words in 3-word windows that occur twice or more in the document
        n = len(w)
        if n >= 3:
            p = tx.Prefix(w.hash)
            at = np.flatnonzero(tx.within(w.first, n, 3))
            key = tx.mix(p.of(at, at + 3) + w.doc()[at].astype(np.uint64) * tx._C1)
            order = np.argsort(key)
            same = key[order][1:] == key[order][:-1]
            twice = np.zeros(len(at), dtype=bool)
            twice[order[1:][same]] = True
            twice[order[:-1][same]] = True
            hit = tx.covered(at[twice], 3, n)
            out[a:b, 5] = tx.group_sums(hit.astype(np.int64), w.first)
    return out


def measure(docs: DataFrame, *keep: str) -> DataFrame:
    """doc_id, the columns ``keep`` and MEASURES of every whole text."""
    src = raw_text(docs, *keep)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = measured(batch.column("text").to_pylist())
            tx.relax()
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *(batch.column(c) for c in keep), *(pa.array(rows[:, i]) for i in range(rows.shape[1]))], names=["doc_id", *keep, *MEASURES])

    kinds = dict(src.dtypes)
    schema = ", ".join(["doc_id long", *(f"`{c}` {kinds[c]}" for c in keep), *(f"{m} long" for m in MEASURES)])
    return src.mapInArrow(run, schema)


def base_failed() -> Column:
    """Fixed rules: fewer than 50 words, or over half of the words in repeated windows."""
    return (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))


def _ratio(name: str) -> Column:
    over, under, *_ = RATIOS[name]
    return F.when(F.col(under) > 0, F.col(over) / F.col(under)).otherwise(F.lit(0.0))


def sketch(measures: DataFrame, keys: list[str], accuracy: float = 0.02) -> DataFrame:
    """keys, ratio, bucket, n: counts in logarithmic buckets (bucket -1: zero). Merge two sketches by adding n."""
    step = math.log((1 + accuracy) / (1 - accuracy))
    values = F.array(*(F.struct(F.lit(r).alias("ratio"), _ratio(r).alias("x")) for r in RATIOS))
    bucket = F.when(F.col("v.x") <= 1e-4, F.lit(-1)).otherwise(F.ceil(F.log(F.col("v.x") / 1e-4) / step).cast("int"))
    return (
        measures.select(*keys, F.explode(values).alias("v"))
        .groupBy(*keys, F.col("v.ratio").alias("ratio"), bucket.alias("bucket"))
        .agg(F.count(F.lit(1)).alias("n"))
    )


def quartiles(sketches: DataFrame, keys: list[str], accuracy: float = 0.02) -> DataFrame:
    """keys, ratio, n, q1, q2, q3 from sketches; a window runs over the buckets of a group, which are few whatever the input."""
    step = math.log((1 + accuracy) / (1 - accuracy))
    w = Window.partitionBy(*keys, "ratio")
    upto = w.orderBy("bucket").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    value = F.when(F.col("bucket") < 0, F.lit(0.0)).otherwise(1e-4 * F.exp((F.col("bucket") - 0.5) * step))
    with_rank = sketches.withColumn("seen", F.sum("n").over(upto)).withColumn("total", F.sum("n").over(w)).withColumn("value", value)
    return with_rank.groupBy(*keys, "ratio").agg(F.max("total").alias("n"), *(F.min(F.when(F.col("seen") * 4 >= F.col("total") * q, F.col("value"))).alias(f"q{q}") for q in (1, 2, 3)))


def thresholds(measures: DataFrame, keys: list[str], fence: float | None = None) -> DataFrame:
    """keys, n and a map ``limits`` of one upper bound for each ratio, from the documents that pass the base rules; ``fence`` is instead of the ratios' own."""
    q = quartiles(sketch(measures.where(~base_failed()), keys), keys)
    floor = F.create_map(*(x for r, (_, _, least, _) in RATIOS.items() for x in (F.lit(r), F.lit(least))))
    times = F.create_map(*(x for r, (*_, own) in RATIOS.items() for x in (F.lit(r), F.lit(own if fence is None else fence))))
    bound = F.col("q2") + times[F.col("ratio")] * F.greatest(F.col("q3") - F.col("q1"), floor[F.col("ratio")])
    return q.withColumn("bound", bound).groupBy(*keys).agg(F.max("n").alias("n"), F.map_from_entries(F.collect_list(F.struct("ratio", "bound"))).alias("limits"))


def judge(measures: DataFrame, least: int = 30, fence: float | None = None, corpus: DataFrame | None = None) -> DataFrame:
    """The measures (with lang and source) with base_failed and kept; ``corpus``: measures that the thresholds follow, if not these.

    One threshold row for each language and source; these joins are left to
    the optimizer, which broadcasts them when small.  The corpus has one row.
    """
    corpus = measures if corpus is None else corpus
    narrow = thresholds(corpus, ["lang", "source"], fence).where(F.col("n") >= least).select("lang", "source", F.col("limits").alias("narrow"))
    wide = thresholds(corpus, ["lang"], fence).where(F.col("n") >= least).select("lang", F.col("limits").alias("wide"))
    whole = thresholds(corpus, [], fence).select(F.col("limits").alias("whole"))
    m, a, b = measures.alias("m"), narrow.alias("a"), wide.alias("b")
    both = m.join(a, F.col("m.lang").eqNullSafe(F.col("a.lang")) & F.col("m.source").eqNullSafe(F.col("a.source")), "left").join(b, F.col("m.lang").eqNullSafe(F.col("b.lang")), "left").crossJoin(F.broadcast(whole))
    narrowest, language, all_ = F.col("a.narrow"), F.col("b.wide"), F.col("whole")
    fails = F.lit(False)
    for r in RATIOS:
        # least() skips nulls: what a group has no limit of its own for
        limit = F.least(narrowest[r], language[r], F.when(F.col("m.lang").isNull() | language.isNull(), all_[r]))
        fails = fails | F.coalesce(_ratio(r) > limit, F.lit(False))
    base = base_failed()
    return both.select("m.*", base.alias("base_failed"), (~base & ~fails).alias("kept"))


def accepted(docs: DataFrame, **options) -> DataFrame:
    """The rows of ``docs`` whose document is kept, columns unchanged.

    Texts are measured twice, once for the thresholds and once where rows are
    kept, so that no text is shuffled; only the thresholds are joined.  A table
    without lang or source is judged as if these were null.
    """
    known = {c.lower() for c in docs.columns}
    groups = [(F.col(c) if c in known else F.lit(None).cast("string")).alias(c) for c in ("lang", "source")]
    src = docs.select(F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("row"), F.coalesce(F.col("text").cast("binary"), F.lit(b"")).alias("text"), *groups)

    place = [c.lower() for c in docs.columns].index("text")

    def taken(*keep: str) -> DataFrame:
        texts_of = [] if "row" in keep else ["text"]

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                texts = batch.column("text") if texts_of else batch.column("row").field(place).cast(pa.binary())
                rows = measured([t or b"" for t in texts.to_pylist()])
                tx.relax()
                yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in keep), *(pa.array(rows[:, i]) for i in range(rows.shape[1]))], names=[*keep, *MEASURES])

        fields = T.StructType([*src.select(*keep).schema.fields, *(T.StructField(m, T.LongType()) for m in MEASURES)])
        return src.select(*keep, *texts_of).mapInArrow(run, fields)

    corpus = written(taken("lang", "source"), "measures")
    return judge(taken("row", "lang", "source"), corpus=corpus, **options).where("kept").select("row.*")
