"""Benchmark decontamination by a positional inverted index (operator 9), native DataFrame functions only.

``index`` stores postings (term, doc, pos) of every document word that the
benchmark also uses; ``doc`` is a hash of doc_id and text.  For each benchmark window the two rarest terms, by their
counts in that index, are its anchors.  The anchors' posting lists are adjusted
by the anchors' offsets in their item and intersected: a document, an item and
a shift between them stay when at least two postings agree on the shift.  An
exact comparison of the words at that shift then gives the windows that occur.

Shuffles: the postings by term (counts, combined before the exchange), the
anchors' postings by (document, item, shift), and the texts once by their hash to
meet their candidates.  No group of rows with one key is gathered anywhere but
a document's own candidates: for each item its words once, and one number for
each shift, of which there are no more than words in both.  The benchmark is broadcast only after its terms
are counted and found fewer than ``broadcast_terms``; else joins shuffle.

Defined cases: null text has no words; an item with fewer words than the window
is one window, an item without words none; repeated documents count each, a
repeated benchmark row is one item, and rows that share an item_id are all that
item's; an empty benchmark leaves every document clean; an empty table gives no
rows; documents that share a doc_id, or have none, are compared each with their
own text; of further columns any name may occur.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from depmine.llm.frames import written

UPPER, LOW = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: What separates words: all ASCII but letters and digits (fixed value of the contract, after lower-casing).
SEPARATOR = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"


def words(text: Column) -> Column:
    """Array of words of a text, A-Z lower-cased; null text: empty."""
    low = F.when(F.octet_length(text) == F.length(text), F.lower(text)).otherwise(F.translate(text, UPPER, LOW))
    return F.array_remove(F.split(F.coalesce(low, F.lit("")), SEPARATOR, -1), "")


def items(benchmark: DataFrame, width: int = 10) -> DataFrame:
    """item_id (as string), words, width of its windows; items without words are left out, and repeated ones are one."""
    return benchmark.select(F.col("item_id").cast("string").alias("item_id"), words(F.col("text")).alias("item_words")).where(F.size("item_words") > 0).distinct().withColumn("width", F.least(F.lit(width), F.size("item_words"))).withColumn("item", F.xxhash64("item_id", "item_words"))


def _sized(df: DataFrame, rows: int, limit: int) -> DataFrame:
    return F.broadcast(df) if rows <= limit else df


def _doc() -> Column:
    """Names a document by doc_id and text, so that rows of one doc_id, or of none, are spread and kept apart."""
    return F.xxhash64(F.col("doc_id"), F.col("text"))


def index(docs: DataFrame, terms: DataFrame | None = None) -> DataFrame:
    """Postings: term (hash), doc, pos; of the words in ``terms`` (column term), or of all words."""
    rows = docs.select(_doc().alias("doc"), F.posexplode(words(F.col("text"))).alias("pos", "word")).select(F.xxhash64("word").alias("term"), "doc", "pos")
    return rows if terms is None else rows.join(terms, "term", "left_semi")


def anchors(parts: DataFrame, counts: DataFrame) -> DataFrame:
    """item, term, at: the places in each item that are one of the two rarest in some window."""
    place = parts.select("item", "width", F.size("item_words").alias("size"), F.posexplode("item_words").alias("at", "word")).withColumn("term", F.xxhash64("word"))
    known = place.join(counts, "term", "left").withColumn("n", F.coalesce("n", F.lit(0)))
    lists = known.groupBy("item").agg(F.first("width").alias("width"), F.first("size").alias("size"), F.array_sort(F.collect_list(F.struct("at", "n", "term"))).alias("places"))
    rarest = F.transform(F.sequence(F.lit(0), F.col("size") - F.col("width")), lambda s: F.slice(F.array_sort(F.transform(F.slice(F.col("places"), s + 1, F.col("width")), lambda p: F.struct(p["n"].alias("n"), p["at"].alias("at"), p["term"].alias("term")))), 1, 2))
    return lists.select("item", F.least(F.col("width"), F.lit(2)).alias("needed"), F.explode(F.array_distinct(F.flatten(rarest))).alias("a")).select("item", "needed", F.col("a.at").alias("at"), F.col("a.term").alias("term"))


def shifts(postings: DataFrame, anchor: DataFrame) -> DataFrame:
    """doc, item, shift where at least two postings (one, in windows of one word) lie at the same shift."""
    return (
        postings.join(anchor, "term")
        .groupBy("doc", "item", (F.col("pos") - F.col("at")).alias("shift"))
        .agg(F.count(F.lit(1)).alias("agree"), F.max("needed").alias("needed"))
        .where(F.col("agree") >= F.col("needed"))
        .select("doc", "item", "shift")
    )


FOUND = "array<struct<item_id:string,item_words:array<string>,width:int,shifts:array<int>>>"


def phrase_matches(docs: DataFrame, benchmark: DataFrame, width: int = 10, broadcast_terms: int = 1_000_000) -> DataFrame:
    """Every row of docs, as a struct ``row``, with doc_id, n_words and matches: array of (item_id, start, width), one for each occurrence of a window."""
    parts = written(items(benchmark, width), "items")
    terms = parts.select(F.explode("item_words").alias("word")).select(F.xxhash64("word").alias("term")).distinct()
    n = terms.count()
    postings = written(index(docs.select("doc_id", "text"), _sized(terms, n, broadcast_terms)), "postings")
    counts = postings.groupBy("term").agg(F.count(F.lit(1)).alias("n"))
    anchor = written(anchors(parts, counts), "anchors")
    found = shifts(postings, _sized(anchor, n, broadcast_terms)).groupBy("doc", "item").agg(F.collect_list("shift").alias("shifts"))
    per_doc = (
        found.join(_sized(parts.select("item", "item_id", "item_words", "width"), n, broadcast_terms), "item")
        .groupBy(F.col("doc").alias("c_doc"))
        .agg(F.collect_list(F.struct("item_id", "item_words", "width", "shifts")).alias("c_found"))
    )
    own = F.col("c_words")

    def occurring(c: Column) -> Column:
        starts = F.sequence(F.lit(0), F.size(c["item_words"]) - c["width"])

        def at(shift: Column) -> Column:
            hit = F.filter(starts, lambda s: (shift + s >= 0) & (F.slice(own, F.greatest(shift + s, F.lit(0)) + 1, c["width"]) == F.slice(c["item_words"], s + 1, c["width"])))
            return F.transform(hit, lambda s: F.struct(c["item_id"].alias("item_id"), (shift + s).alias("start"), c["width"].alias("width")))

        return F.flatten(F.transform(c["shifts"], at))

    rows = docs.select(F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("row"), "doc_id", "text").withColumn("c_doc", _doc())
    return (
        rows.join(per_doc, "c_doc", "left")
        .withColumn("c_words", words(F.col("text")))
        .select("row", "doc_id", F.size("c_words").cast("long").alias("n_words"), F.flatten(F.transform(F.coalesce("c_found", F.array().cast(FOUND)), occurring)).alias("matches"))
    )


def report(docs: DataFrame, benchmark: DataFrame, **options) -> DataFrame:
    """doc_id, n_words, n_hit, n_items, items_sha256, contaminated of every document."""
    m = phrase_matches(docs.select("doc_id", "text"), benchmark, **options)
    places = F.array_distinct(F.flatten(F.transform("matches", lambda x: F.sequence(x["start"], x["start"] + x["width"] - 1))))
    ids = F.array_sort(F.array_distinct(F.transform("matches", lambda x: x["item_id"])))
    n_hit = F.when(F.size("matches") == 0, F.lit(0)).otherwise(F.size(places)).cast("long")
    return m.select("doc_id", "n_words", n_hit.alias("n_hit"), F.size(ids).cast("long").alias("n_items"), F.sha2(F.array_join(ids, ",").cast("binary"), 256).alias("items_sha256"), (F.size("matches") > 0).alias("contaminated"))


def clean(docs: DataFrame, benchmark: DataFrame, **options) -> DataFrame:
    """The rows of docs in which no benchmark window occurs; columns unchanged."""
    return phrase_matches(docs, benchmark, **options).where(F.size("matches") == 0).select("row.*")


def proximity_matches(docs: DataFrame, benchmark: DataFrame, slop: int = 3, width: int = 10) -> DataFrame:
    """doc_id, item_id, start of every row of docs: places where two anchors of an item occur in a document with their distance changed by at most ``slop``.

    Shifts are compared within cells of slop + 1, each posting entering its cell and the next, so that pairs meet by equality.
    Of one anchor at most slop further postings lie within slop, so the next slop + 1 of a cell tell whether another anchor does.
    """
    parts = written(items(benchmark, width), "items")
    terms = parts.select(F.explode("item_words").alias("word")).select(F.xxhash64("word").alias("term")).distinct()
    postings = written(index(docs.select("doc_id", "text"), _sized(terms, terms.count(), 1_000_000)), "postings")
    anchor = anchors(parts, postings.groupBy("term").agg(F.count(F.lit(1)).alias("n")))
    shift = F.col("pos") - F.col("at")
    cell = F.floor(shift / (slop + 1))
    rows = postings.join(anchor, "term").select("doc", "item", "at", shift.alias("shift"), F.explode(F.array(cell, cell + 1)).alias("cell"))
    near = rows.groupBy("doc", "item", "cell").agg(F.min("shift").alias("start"), F.array_sort(F.collect_set(F.struct("shift", "at"))).alias("seen"))
    pair = F.exists(F.sequence(F.lit(1), F.greatest(F.size("seen") - 1, F.lit(1))), lambda i: F.exists(F.slice(F.col("seen"), i + 1, slop + 1), lambda y: (y["shift"] - F.element_at("seen", i)["shift"] <= slop) & (y["at"] != F.element_at("seen", i)["at"])))
    found = near.where((F.size("seen") > 1) & pair).join(parts.select("item", "item_id"), "item").groupBy("doc", "item_id").agg(F.min("start").cast("long").alias("start"))
    return docs.select("doc_id", _doc().alias("doc")).join(found, "doc").select("doc_id", "item_id", "start")
