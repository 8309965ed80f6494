"""Language identification (operator 10): interpolated Kneser-Ney character models.

One model for each language, over the characters (code points, lower case for
A-Z) of words; a word is read between boundary marks, so a character's context
reaches back to the word's beginning at most and a word's log-probability
depends on the word alone.  The n-grams of a block of languages share sorted
arrays of 64-bit hashes, one for each order, with a column of interpolated
probabilities and one of interpolation weights for each language; a character is
looked up from the longest n-gram down.  A text gets the language of least
cross-entropy per character.  ``score`` is the share of that language in a
softmax of the negative cross-entropies; a text is ``rejected`` when its
cross-entropy is above what nearly all learned texts in that language have.

Training counts every word of every row to learn from: words by language, then
the n-grams of distinct words, are summed up by Spark, and only distinct n-grams
with their counts reach the driver.  Temperature and rejection limits come from
all these rows too: each is measured by a model of the rows of the other half (a
text's half is given by its hash, so equal texts are in one).

Defined cases: null text or text without a letter is ``und`` with score 0;
languages without a word to learn from cannot be predicted; without any every
text is ``und``; repeated rows are counted and scored each; a language whose words
lie in one half only is never rejected.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import pyarrow.compute
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from depmine.llm import text as tx
from depmine.llm.frames import raw_text

ORDER = 5
MARK = 0x10FFFF + 1  # word boundary
LANGS = 8  # languages in one block: an n-gram has a column for each language of its block, whether it occurs there or not
GRID = (1, 2, 4, 8, 16, 32, 64)  # temperatures that are tried
STEP = 1 << 10  # cross-entropies are told apart to this part of a unit where limits are set
UNIT = 1 << 20  # losses are summed up as whole numbers of this part of a unit, so in any order alike
SLACK = 0.5  # between the limit and the cross-entropy that 999 of 1000 texts keep below


def _distinct_words(texts: list[bytes]) -> tuple[list[bytes], np.ndarray, np.ndarray]:
    """Distinct words of a chunk, for each text and distinct word a number: (words, word number of each word, first word of each text)."""
    w = tx.Words(texts, lower=True)
    if not len(w):
        return [], np.zeros(0, np.int64), w.first
    _, at, number = np.unique(w.hash, return_index=True, return_inverse=True)
    low = tx.LOWER[w.buf].tobytes()
    return [low[a:b] for a, b in zip(w.start[at].tolist(), w.end[at].tolist(), strict=True)], number, w.first


def _code_points(words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """All words, each followed by MARK, as code points; where each word begins (with the end)."""
    text = "\n".join([w.decode("utf-8", "replace") for w in words] + [""])
    points = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), dtype=np.uint32).astype(np.uint64)
    stop = points == 10
    points[stop] = MARK
    return points, np.concatenate(([0], np.flatnonzero(stop) + 1))


def _grams(points: np.ndarray, first: np.ndarray, order: int) -> list[tuple[np.ndarray, np.ndarray]]:
    """For n = 1..order: the hash of the n-gram that ends at each character, and whether the n characters lie in the word or its opening mark.

    The opening mark stands for the mark of the word before, so n-grams reach back to it and no further.
    """
    back = np.arange(len(points)) - np.repeat(first[:-1], np.diff(first)) + 1  # characters before, with the opening mark
    value = tx.mix(points * tx._C1 + tx.U(1))
    opening = tx.mix(np.array([MARK], dtype=np.uint64) * tx._C1 + tx.U(1))[0]
    h = value.copy()
    out = [(h, np.ones(len(points), bool))]
    for n in range(2, order + 1):
        earlier = np.full(len(points), opening, dtype=np.uint64)
        k = n - 1
        inside = back > k
        earlier[inside] = value[np.flatnonzero(inside) - k]
        h = tx.mix(h * tx._C2 + earlier)
        out.append((h, back >= k))
    return out


@dataclass
class Block:
    """Some languages' n-grams."""

    unseen: float
    langs: int
    keys: list[np.ndarray] = field(default_factory=list)  # by order: sorted n-gram hashes
    prob: list[np.ndarray] = field(default_factory=list)  # interpolated probabilities, a column for each language
    contexts: list[np.ndarray] = field(default_factory=list)  # by order: sorted hashes of contexts (n - 1 characters)
    weight: list[np.ndarray] = field(default_factory=list)  # their interpolation weights

    def probabilities(self, grams, points: np.ndarray, first: np.ndarray) -> np.ndarray:
        n = len(points)
        out = np.full((n, self.langs), self.unseen)
        factor = np.ones_like(out)
        open_ = np.arange(n)
        for k in range(len(self.keys), 0, -1):
            h, inside = grams[k - 1]
            here = open_[inside[open_]]
            at, found = _find(self.keys[k - 1], h[here])
            hit = here[found]
            out[hit] = factor[hit] * self.prob[k - 1][at[found]]
            miss = here[~found]
            at, found = _find(self.contexts[k - 1], _context(grams, points, first, k)[miss])
            factor[miss[found]] *= self.weight[k - 1][at[found]]
            done = np.zeros(n, dtype=bool)
            done[hit] = True
            open_ = open_[~done[open_]]
        out[open_] = factor[open_] * self.unseen
        return out


@dataclass
class Model:
    langs: list[str]
    blocks: list[Block] = field(default_factory=list)
    known: np.ndarray | None = None  # which languages have words
    scale: float = 1.0
    limit: np.ndarray | None = None

    def word_logs(self, words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Log-probability of each word in each language, and its characters with the closing mark."""
        points, first = _code_points(words)
        prob = self._probabilities(points, first)
        return tx.group_sums(np.log(prob), first), np.diff(first)

    def _probabilities(self, points: np.ndarray, first: np.ndarray) -> np.ndarray:
        grams = _grams(points, first, len(self.blocks[0].keys))
        return np.concatenate([b.probabilities(grams, points, first) for b in self.blocks], axis=1)

    def entropies(self, texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Cross-entropy per character of each text in each language; characters (0: no word)."""
        out, size = np.zeros((len(texts), len(self.langs))), np.zeros(len(texts), dtype=np.int64)
        for a, b in tx.chunks(texts, 1 << 21):
            words, number, first = _distinct_words(texts[a:b])
            if not words:
                continue
            logs, chars = self.word_logs(words)
            size[a:b] = tx.group_sums(chars[number], first)
            for j in range(len(self.langs)):
                out[a:b, j] = -tx.group_sums(logs[number, j], first) / np.maximum(size[a:b], 1)
        return out, size

    def predict(self, texts: list[bytes]) -> tuple[list[str], np.ndarray, np.ndarray, np.ndarray]:
        """Language, score, cross-entropy and rejection of each text."""
        n = len(texts)
        letter = np.fromiter((has_letter(t) for t in texts), dtype=bool, count=n)
        if not self.langs or not n:
            return ["und"] * n, np.zeros(n), np.zeros(n), np.ones(n, bool)
        ce, _ = self.entropies(texts)
        best = ce.argmin(axis=1)
        least = ce[np.arange(n), best]
        score = 1 / np.exp(-self.scale * (ce - least[:, None])).sum(axis=1)
        rejected = (least > self.limit[best]) | ~letter
        return [self.langs[j] if ok else "und" for j, ok in zip(best.tolist(), letter.tolist(), strict=True)], np.where(letter, score, 0.0), least, rejected


def has_letter(text: bytes) -> bool:
    """Whether a text has a character of Unicode's letter categories."""
    low = text.translate(None, delete=_NOT_LETTERS)
    if low:
        return True
    return not text.isascii() and any(c.isalpha() for c in text.decode("utf-8", "replace"))


_NOT_LETTERS = bytes(b for b in range(256) if not (65 <= b <= 90 or 97 <= b <= 122))


def _find(keys: np.ndarray, wanted: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    at = np.searchsorted(keys, wanted)
    at[at == len(keys)] = 0
    return at, (keys[at] == wanted) if len(keys) else np.zeros(len(wanted), bool)


def _context(grams, points: np.ndarray, first: np.ndarray, k: int) -> np.ndarray:
    """Hash of the k - 1 characters before each character: the (k-1)-gram that ends one place earlier (order 1: one context)."""
    n = len(points)
    if k == 1:
        return np.zeros(n, dtype=np.uint64)
    h = np.empty(n, dtype=np.uint64)
    h[1:] = grams[k - 2][0][:-1]
    opening = tx.mix(np.array([MARK], dtype=np.uint64) * tx._C1 + tx.U(1))[0]
    g = opening
    with np.errstate(over="ignore"):
        for _ in range(k - 2):
            g = tx.mix(np.array([g * tx._C2 + opening]))[0]
    h[first[:-1]] = g
    return h


def _ngrams(points: np.ndarray, first: np.ndarray, counts: np.ndarray, order: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """The distinct n-grams that others follow from, as rows of code points, with their counts (a column for each of ``counts``, which has a row for each word).

    These are the longest ones and shorter ones at a word's beginning; the rest are ends of them.
    """
    weight = np.repeat(counts, np.diff(first), axis=0)
    marked = np.concatenate((np.array([MARK], points.dtype), points)).astype(np.uint32)
    for k, (h, inside) in enumerate(_grams(points, first, order), start=1):
        at = np.flatnonzero(inside)
        if k < order:
            at = at[marked[at - k + 2] == MARK] if k > 1 else at[:0]
        _, one, number = np.unique(h[at], return_index=True, return_inverse=True)
        total = np.stack([np.bincount(number, weights=weight[at, c], minlength=len(one)) for c in range(counts.shape[1])], axis=1)
        yield marked[at[one][:, None] + np.arange(2 - k, 2)], total.astype(np.int64)


def _hashes(grams: np.ndarray) -> np.ndarray:
    """The hashes that ``_grams`` gives to n-grams, here rows of code points (no code points: the one empty context)."""
    if not grams.shape[1]:
        return np.zeros(len(grams), dtype=np.uint64)
    value = tx.mix(grams.astype(np.uint64) * tx._C1 + tx.U(1))
    h = value[:, -1].copy()
    for i in range(grams.shape[1] - 2, -1, -1):
        h = tx.mix(h * tx._C2 + value[:, i])
    return h


def _all_orders(given: list[tuple[np.ndarray, np.ndarray]]) -> list[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """By order: the distinct n-grams of one language, their hashes and Kneser-Ney counts.

    given: by order, distinct n-grams and how often they occur, as of ``_ngrams``.  Any other n-gram counts how many different characters come before it.
    """
    out = []
    ends = np.zeros((0, len(given)), dtype=np.uint32)
    for k in range(len(given), 0, -1):
        grams, count = given[k - 1]
        grams, count = grams[count > 0], count[count > 0]
        h = _hashes(ends)
        keys, at, kinds = np.unique(h, return_index=True, return_counts=True)
        grams = np.concatenate((ends[at], grams))
        out.append((grams, np.concatenate((keys, _hashes(grams[len(at) :]))), np.concatenate((kinds, count)).astype(np.float64)))
        ends = grams[:, 1:]
    return out[::-1]


def _model(langs: list[str], given: list[list[tuple[np.ndarray, np.ndarray]]]) -> Model:
    """Interpolated Kneser-Ney with one discount for each order and language, estimated from counts of counts; given: as for ``_all_orders``, of each language."""
    every = [_all_orders(g) for g in given]
    letters = np.unique(np.concatenate([e[0][1] for e in every]))
    model = Model(langs, known=np.array([len(e[0][1]) > 0 for e in every]))
    for a in range(0, len(langs), LANGS):
        model.blocks.append(_block(every[a : a + LANGS], 1.0 / (len(letters) + 1)))
    return model


def _block(every: list[list[tuple[np.ndarray, np.ndarray, np.ndarray]]], unseen: float) -> Block:
    block = Block(unseen, len(every))
    for k in range(len(every[0])):
        keys, at = np.unique(np.concatenate([e[k][1] for e in every]), return_index=True)
        grams = np.concatenate([e[k][0] for e in every])[at]
        before = _hashes(grams[:, :-1])
        contexts = np.unique(before)
        before = np.searchsorted(contexts, before)
        direct, weight = np.zeros((len(keys), len(every))), np.ones((len(contexts), len(every)))
        for j, e in enumerate(every):
            _, own, count = e[k]
            ones, twos = (count == 1).sum(), (count == 2).sum()
            d = min(0.95, max(0.1, ones / max(1.0, ones + 2.0 * twos)))
            at = np.searchsorted(keys, own)
            c = before[at]
            total = np.bincount(c, weights=count, minlength=len(contexts))
            kinds = np.bincount(c, minlength=len(contexts))
            direct[at, j] = (count - d) / total[c]
            weight[:, j] = np.where(total > 0, d * kinds / np.maximum(total, 1), 1.0)
        lower = block.prob[k - 1][np.searchsorted(block.keys[k - 1], _hashes(grams[:, 1:]))] if k else unseen
        block.contexts.append(contexts)
        block.weight.append(weight)
        block.keys.append(keys)
        block.prob.append(direct + weight[before] * lower)
    return block


def fit(samples: dict[str, list[bytes]], order: int = ORDER) -> Model:
    """A model of texts at hand.

    Every fifth text is held back from counting, to fit the score's temperature and the rejection limits.
    """
    given = []
    for _, texts in sorted(samples.items()):
        words, number, _ = _distinct_words([t for i, t in enumerate(texts) if i % 5 or len(texts) < 5])
        points, first = _code_points(words)
        given.append([(g, n[:, 0]) for g, n in _ngrams(points, first, np.bincount(number, minlength=len(words))[:, None], order)])
    model = Model(sorted(samples))
    if not model.langs:
        return model
    model = _model(model.langs, given)
    _calibrate(model, samples)
    return model


def _losses(ce: np.ndarray, truth: np.ndarray) -> np.ndarray:
    """Log-losses of the softmax for each text (row) and temperature (column)."""
    gap = ce - ce.min(axis=1, keepdims=True)
    return np.stack([s * gap[np.arange(len(truth)), truth] + np.log(np.exp(-s * gap).sum(axis=1)) for s in GRID], axis=1)


def _calibrate(model: Model, samples: dict[str, list[bytes]]) -> None:
    rows, truth = [], []
    model.limit = np.full(len(model.langs), np.inf)
    for j, lang in enumerate(model.langs):
        held = samples[lang][::5]
        ce, size = model.entropies(held)
        if len(ce):
            model.limit[j] = np.quantile(ce[:, j], 0.999) + SLACK
        rows.append(ce[size > 0])
        truth += [j] * int((size > 0).sum())
    if truth:
        model.scale = float(GRID[int(np.argmin(_losses(np.concatenate(rows), np.array(truth)).mean(axis=0)))])


def _learned(docs: DataFrame, learn: Column) -> DataFrame:
    """text, lang and half (0 or 1) of the rows to learn from."""
    rows = raw_text(docs.where(learn & F.col("lang").isNotNull() & F.col("text").isNotNull()), F.col("lang").cast("string").alias("lang"))
    return rows.select("text", "lang", F.pmod(F.xxhash64("text"), F.lit(2)).cast("int").alias("half"))


def _word_counts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """lang, word and its occurrences in the two halves, summed up as far as a bounded table holds them."""
    table: dict[str, tuple[dict[bytes, int], dict[bytes, int]]] = {}
    held = 0

    def flushed() -> Iterator[pa.RecordBatch]:
        for lang, (one, two) in table.items():
            both = [two.pop(w, 0) for w in one]
            for word, n0, n1 in ((one.keys(), one.values(), both), (two.keys(), [0] * len(two), two.values())):
                yield pa.RecordBatch.from_arrays([pa.array([lang] * len(word), pa.string()), pa.array(word, pa.binary()), pa.array(n0, pa.int64()), pa.array(n1, pa.int64())], names=["lang", "word", "n0", "n1"])
        table.clear()

    for batch in batches:
        texts, langs, halves = (batch.column(c).to_pylist() for c in ("text", "lang", "half"))
        for a, b in tx.chunks(texts, 1 << 21):
            groups: dict[tuple[str, int], list[bytes]] = {}
            for t, *key in zip(texts[a:b], langs[a:b], halves[a:b], strict=True):
                groups.setdefault(tuple(key), []).append(t)
            for (lang, half), own in groups.items():
                words, number, _ = _distinct_words(own)
                found = table.setdefault(lang, ({}, {}))[half]
                for w, n in zip(words, np.bincount(number, minlength=len(words)).tolist(), strict=True):
                    if w not in found:
                        held += len(w) + 150
                    found[w] = found.get(w, 0) + n
            if held > 40_000_000:
                yield from flushed()
                held = 0
    yield from flushed()
    tx.relax()


def _gram_counts(order: int):
    """From distinct words by language to n-grams (``_ngrams``; text, a mark as newline) with their counts, summed up within a chunk."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[str, tuple[list[bytes], list[tuple[int, int]]]] = {}
        size = 0

        def flushed() -> Iterator[pa.RecordBatch]:
            for lang, (words, counts) in held.items():
                points, first = _code_points(words)
                for k, (grams, n) in enumerate(_ngrams(points, first, np.array(counts), order), start=1):
                    text = np.where(grams == MARK, 10, grams).astype("<u4").tobytes().decode("utf-32-le")
                    yield pa.RecordBatch.from_arrays([pa.array([lang] * len(grams), pa.string()), pa.array([text[i : i + k] for i in range(0, len(text), k)], pa.string()), pa.array(n[:, 0]), pa.array(n[:, 1])], names=["lang", "gram", "n0", "n1"])
            held.clear()

        for batch in batches:
            for lang, word, n0, n1 in zip(*(batch.column(c).to_pylist() for c in ("lang", "word", "n0", "n1")), strict=True):
                words, counts = held.setdefault(lang, ([], []))
                words.append(word)
                counts.append((n0, n1))
                size += len(word) + 1
                if size > 1 << 19:
                    yield from flushed()
                    size = 0
        yield from flushed()
        tx.relax()

    return run


def _bytes(strings: pa.StringArray) -> bytes:
    """An array's strings one after another."""
    strings = strings.cast(pa.large_string())
    at = np.frombuffer(strings.buffers()[1], dtype=np.int64)[strings.offset : strings.offset + len(strings) + 1]
    return strings.buffers()[2].to_pybytes()[at[0] : at[-1]] if len(strings) else b""


def _counted(rows: DataFrame, order: int) -> tuple[list[str], list[list[tuple[np.ndarray, np.ndarray]]]]:
    """The languages, and of each by order its n-grams and their counts in the two halves."""
    both = [F.sum(c).alias(c) for c in ("n0", "n1")]
    words = rows.mapInArrow(_word_counts, "lang string, word binary, n0 long, n1 long").groupBy("lang", "word").agg(*both)
    grams = words.mapInArrow(_gram_counts(order), "lang string, gram string, n0 long, n1 long").groupBy("lang", "gram").agg(*both).toArrow()
    langs = sorted(grams.column("lang").unique().to_pylist())
    counts = np.stack([grams.column(c).to_numpy() for c in ("n0", "n1")], axis=1)
    number = pa.compute.index_in(grams.column("lang"), pa.array(langs, pa.string())).to_numpy()
    length = pa.compute.utf8_length(grams.column("gram")).to_numpy()
    given = []
    for j in range(len(langs)):
        given.append([])
        for k in range(1, order + 1):
            at = np.flatnonzero((number == j) & (length == k))
            text = b"".join([_bytes(c) for c in grams.column("gram").take(pa.array(at)).chunks]).decode("utf-8")
            points = np.frombuffer(text.encode("utf-32-le"), dtype=np.uint32).reshape(len(at), k)
            given[j].append((np.where(points == 10, np.uint32(MARK), points), counts[at]))
    return langs, given


def _measured(rows: DataFrame, model: Model) -> Counter[tuple[int, int]]:
    """How many of these rows' cross-entropies in their own language (by number) lie in each bin, and with -1 as language the loss by temperature; rows in languages that the model does not know are left out."""
    sent = rows.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = sent.value
        place = {lang: j for j, lang in enumerate(model.langs) if model.known[j]}
        loss, bins = np.zeros(len(GRID), dtype=np.int64), Counter()
        for batch in batches:
            truth = np.array([place.get(x, -1) for x in batch.column("lang").to_pylist()])
            texts, truth = batch.column("text").filter(pa.array(truth >= 0)).to_pylist(), truth[truth >= 0]
            ce, size = model.entropies(texts)
            ce, truth = ce[size > 0], truth[size > 0]
            if len(truth):
                loss += np.rint(_losses(ce, truth) * UNIT).astype(np.int64).sum(axis=0)
                bins.update(zip(truth.tolist(), (ce[np.arange(len(truth)), truth] * STEP).astype(np.int64).tolist(), strict=True))
        out = [(-1, g, n) for g, n in enumerate(loss.tolist())] + [(j, b, n) for (j, b), n in bins.items()]
        yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*out, strict=True)], names=["lang", "bin", "n"])
        tx.relax()

    found = rows.mapInArrow(run, "lang long, bin long, n long").groupBy("lang", "bin").agg(F.sum("n").alias("n")).collect()
    sent.unpersist()
    return Counter({(r["lang"], r["bin"]): r["n"] for r in found})


def train(docs: DataFrame, learn: Column, order: int = ORDER) -> Model:
    """Fit on all rows where ``learn`` holds and text and lang are not null."""
    rows = _learned(docs, learn)
    langs, given = _counted(rows, order)
    if not langs:
        return Model([])
    found: Counter[tuple[int, int]] = Counter()
    for half in (0, 1):  # one after the other, so that one model is held at a time
        found.update(_measured(rows.where(F.col("half") == half), _model(langs, [[(g, n[:, 1 - half]) for g, n in own] for own in given])))
    model = _model(langs, [[(g, n.sum(axis=1)) for g, n in own] for own in given])
    losses = [found.pop((-1, g), 0) for g in range(len(GRID))]
    if any(losses):
        model.scale = float(GRID[int(np.argmin(losses))])
    model.limit = np.full(len(langs), np.inf)
    bins: dict[int, list[tuple[int, int]]] = {}
    for (j, b), n in found.items():
        bins.setdefault(j, []).append((b, n))
    for j, own in bins.items():
        at, n = np.array(sorted(own)).T
        model.limit[j] = (at[np.searchsorted(np.cumsum(n), 0.999 * n.sum())] + 1) / STEP + SLACK
    return model


def predict(docs: DataFrame, model: Model, *keep: str) -> DataFrame:
    """doc_id, the columns ``keep``, lang_pred, score, cross_entropy and rejected of every whole text."""
    src = raw_text(docs, *keep)
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            lang, score, ce, rejected = sent.value.predict(batch.column("text").to_pylist())
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *(batch.column(c) for c in keep), pa.array(lang, pa.string()), pa.array(score), pa.array(ce), pa.array(rejected)], names=["doc_id", *keep, "lang_pred", "score", "cross_entropy", "rejected"])

    kinds = dict(src.dtypes)
    return src.mapInArrow(run, ", ".join(["doc_id long", *(f"`{c}` {kinds[c]}" for c in keep), "lang_pred string, score double, cross_entropy double, rejected boolean"]))
