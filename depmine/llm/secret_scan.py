"""Secret scanning (operator 4): fixed patterns and a linear-chain conditional random field.

The patterns (``base_spans``) are exact.  The random field reads a text as a
sequence of words and tags each as outside (O), the beginning (B) or the inside
(I) of a secret, from features of the word's shape, its neighbours and the
whole file; Viterbi decoding gives the best sequence.  A word whose emission
favours O by more than all transitions around it can gain is O in the best
sequence, so decoding runs over the stretches between such words only and is
still exact.

The field is trained here, by maximum likelihood, on windows of words of a
bounded sample of documents (``frames.sampled``; the bounds are parameters); all
whole texts are scanned.  The patterns' own matches would teach it the patterns
only, so most of what it learns from is made up: random keys, encoded strings,
pass phrases and key blocks put between the words of sampled texts, half of them
without any telling word near them, and beside them look-alikes that are no
secrets (addresses, links, dates, numbers, names).  In half of the windows the
features that name the patterns' own marks are blanked.  ``margin`` is taken off
the tags of secrets, which are far rarer in texts than in the windows.  Texts of
fewer words than a window are not learned from.  The weights are a few hundred
numbers and are sent to all tasks.

Spans are code points, end exclusive.  Pattern spans always stay; spans of the
field that overlap none of them are added, under the kind ``field``.

Defined cases: null text is empty and has no span; a sample without a text that
is long enough gives a field that adds nothing; repeated rows are scanned each.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from depmine.llm import text as tx
from depmine.llm.frames import raw_text, sampled

KINDS = ("assign", "access", "hex", "field")
# Fixed patterns of the contract.
ASSIGN = re.compile(r"""(?i:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.ASCII)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]+")
KEYWORD = re.compile(rb"password|passwd|secret|token|api_?key")
MASK = "<secret>"


def base_spans(text: str) -> list[tuple[int, int, int, int]]:
    """(start, kind number, end, where the secret itself starts) of the patterns' matches, sorted."""
    found = [(m.start(), 0, m.end(), m.start(2)) for m in ASSIGN.finditer(text) if m.end(2) - m.start(2) >= 6]
    found += [(m.start(), 1, m.end(), m.start()) for m in ACCESS.finditer(text) if m.end() - m.start() >= 20]
    found += [(m.start(), 2, m.end(), m.start()) for m in HEX.finditer(text) if m.end() - m.start() >= 24]
    return sorted(found)


_HEX = np.zeros(256, dtype=bool)
_HEX[[*range(48, 58), *range(97, 103)]] = True


def may_match(text: bytes) -> bool:
    """False only where no pattern can match (hexadecimal runs aside)."""
    if b"AKIA" in text:
        return True
    low = text.lower()
    return b"passw" in low or b"secret" in low or b"token" in low or b"key" in low


# --- features -----------------------------------------------------------------


def _table(chars: str) -> np.ndarray:
    t = np.zeros(256, dtype=bool)
    t[list(chars.encode())] = True
    return t


_DIGIT, _LOWER, _UPPER = (_table(x) for x in ("0123456789", "abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ"))
_SECRET = _DIGIT | _LOWER | _UPPER | _table("+/_.=-")
_JOIN = _table("=:")
_HIGH = np.arange(256) >= 128
_VOWEL = _table("aeiouyAEIOUY")
_ADDRESS = _table("@")
#: Classes whose changes within a word are counted: digits, small letters, capitals, all else.
_KIND = np.full(256, 3, dtype=np.uint8)
_KIND[_DIGIT], _KIND[_LOWER], _KIND[_UPPER] = 0, 1, 2
N_SHAPE = 29
N_FILE = 4
N_FEATURES = N_SHAPE + 9 + N_FILE


def emissions_input(texts: list[bytes]) -> tuple[tx.Words, np.ndarray]:
    """Words of a chunk and a matrix of their features (words, N_FEATURES)."""
    w = tx.Words(texts, hashed=False)
    n = len(w)
    counts = []
    kind = _KIND[w.buf]
    change = np.zeros(len(kind), dtype=bool)
    change[1:] = kind[1:] != kind[:-1]
    change[w.start] = False
    for mark in (*(t[w.buf] for t in (_DIGIT, _LOWER, _UPPER, _HEX, _SECRET, _JOIN, _HIGH, _VOWEL, _ADDRESS)), change):
        upto = np.zeros(len(w.buf) + 1, dtype=np.int32)
        np.cumsum(mark, out=upto[1:])
        counts.append(upto[w.end] - upto[w.start])
    digit, lower, upper, hexa, secret, join, high, vowel, address, changes = counts
    size = (w.end - w.start).astype(np.int32)
    keyword = np.zeros(n, dtype=bool)
    raw = w.buf.tobytes()
    for m in KEYWORD.finditer(raw.lower()):
        keyword[np.searchsorted(w.start, m.start(), side="right") - 1] = True
    access = np.zeros(n, dtype=bool)
    at = raw.find(b"AKIA")
    while at >= 0:
        access[np.searchsorted(w.start, at, side="right") - 1] = True
        at = raw.find(b"AKIA", at + 4)
    x = np.zeros((n, N_FEATURES), dtype=np.float32)
    for j, (a, b) in enumerate(((0, 4), (4, 8), (8, 16), (16, 24), (24, 40), (40, 1 << 30))):
        x[:, j] = (size >= a) & (size < b)
    shape = [
        digit > 0,
        lower > 0,
        upper > 0,
        (digit > 0) & (lower + upper > 0),
        hexa >= size - 4,
        (digit > 0) & (lower > 0) & (upper > 0),
        join > 0,
        2 * (digit + lower + upper + high) < size,
        access,
        keyword,
        high > 0,
        secret >= size - 3,
        10 * digit >= 3 * size,
        keyword & (join > 0) & (size >= 12),
        digit == size,
        (size >= 16) & (digit >= 3) & (secret >= size - 6) & (lower + upper >= 6),
        address > 0,
        changes >= 3,
        changes >= 6,
        4 * changes >= size,
        5 * vowel < lower + upper,
        (size >= 12) & (changes >= 4) & (address == 0),
        (size >= 20) & (changes >= 8) & (address == 0) & (secret >= size - 4),
    ]
    for j, f in enumerate(shape):
        x[:, 6 + j] = f
    if n:
        edge_first, edge_last = w.first[:-1][w.counts() > 0], w.first[1:][w.counts() > 0] - 1
        ends_join = _JOIN[w.buf[w.end - 1]]
        plain = (lower + high) >= size - 1

        def shifted(f: np.ndarray, by: int) -> np.ndarray:
            out = np.zeros(n, dtype=bool)
            doc = w.doc()
            if by > 0:
                out[by:] = f[:-by] & (doc[by:] == doc[:-by])
            else:
                out[:by] = f[-by:] & (doc[:by] == doc[-by:])
            return out

        near = [shifted(keyword, 1), shifted(keyword, 2), shifted(keyword, -1), shifted(ends_join, 1), shifted(plain, 1), shifted(plain, -1), shifted((digit > 0) & (size >= 8), 1)]
        for j, f in enumerate(near):
            x[:, N_SHAPE + j] = f
        x[edge_first, N_SHAPE + 7] = 1
        x[edge_last, N_SHAPE + 8] = 1
        total = np.maximum(tx.group_sums(size.astype(np.int64), w.first), 1)
        files = [
            tx.group_sums(keyword.astype(np.int64), w.first) > 0,
            20 * tx.group_sums(digit.astype(np.int64), w.first) > total,
            20 * (total - tx.group_sums((digit + lower + upper + high).astype(np.int64), w.first)) > total,
            w.counts() < 100,
        ]
        for j, f in enumerate(files):
            x[:, N_SHAPE + 9 + j] = np.repeat(f, w.counts())
    return w, x


# --- the field -----------------------------------------------------------------

O, B, I = 0, 1, 2  # noqa: E741
BARRED = -1e6


@dataclass
class Field:
    """emit: (features + 1, 3) with a bias row; move: (3, 3) from tag to tag; start: (3,)."""

    emit: np.ndarray
    move: np.ndarray
    start: np.ndarray

    def emissions(self, x: np.ndarray) -> np.ndarray:
        return x @ self.emit[:-1] + self.emit[-1]

    def tags(self, x: np.ndarray, first: np.ndarray) -> np.ndarray:
        """Best tags of the words of all documents; document i has words first[i]:first[i+1]."""
        e = self.emissions(x)
        n = len(e)
        out = np.zeros(n, dtype=np.int8)
        if not n:
            return out
        allowed = self.move[self.move > BARRED / 2]
        room = 4 * (allowed.max() - allowed.min()) + np.abs(self.start[self.start > BARRED / 2]).max() + max(0.0, float((e[:, I] - e[:, B]).max()))
        sure = e[:, O] - np.maximum(e[:, B], e[:, I]) > room
        opens = np.zeros(n, dtype=bool)
        opens[first[:-1][np.diff(first) > 0]] = True
        begin = ~sure & (opens | np.concatenate(([True], sure[:-1])))
        starts = np.flatnonzero(begin)
        if not len(starts):
            return out
        # a stretch ends before the next sure word or document
        stop = np.flatnonzero(np.concatenate((sure | opens, [True])))
        ends = stop[np.searchsorted(stop, starts, side="right")]
        self._decode(e, starts, ends, opens, np.append(sure & ~opens, False), out)
        return out

    def _decode(self, e, starts, ends, opens, sure, out) -> None:
        """Viterbi over all stretches side by side, the longest first."""
        size = ends - starts
        order = np.argsort(-size, kind="stable")
        starts, ends, size = starts[order], ends[order], size[order]
        best = e[starts] + np.where(opens[starts][:, None], self.start, self.move[O])
        back = []
        for step in range(1, size[0]):
            k = np.searchsorted(-size, -step, side="left")  # stretches longer than step
            scores = best[:k, :, None] + self.move
            back.append(scores.argmax(axis=1).astype(np.int8))
            best[:k] = scores.max(axis=1) + e[starts[:k] + step]
        final = best + np.where(sure[ends][:, None], self.move[:, O], 0.0)
        tag = final.argmax(axis=1)
        out[ends - 1] = tag
        for step in range(size[0] - 1, 0, -1):
            k = len(back[step - 1])
            tag[:k] = back[step - 1][np.arange(k), tag[:k]]
            out[starts[:k] + step - 1] = tag[:k]


def fit(x: np.ndarray, y: np.ndarray, steps: int = 100, rate: float = 0.2, l2: float = 1e-3) -> Field:
    """Maximum likelihood over windows x (windows, length, features) with tags y, by Adam; forward-backward for all windows at once."""
    n, length, k = x.shape
    barred = np.zeros((3, 3))
    barred[O, I] = BARRED
    no_start = np.array([0.0, 0.0, BARRED])
    theta = [np.zeros((k + 1, 3)), np.zeros((3, 3)), np.zeros(3)]
    m, v = [np.zeros_like(t) for t in theta], [np.zeros_like(t) for t in theta]
    one = np.eye(3)[y]
    xb = np.concatenate([x, np.ones((n, length, 1), x.dtype)], axis=2).reshape(n * length, k + 1).astype(np.float64)
    goal = [xb.T @ one.reshape(n * length, 3), np.einsum("nls,nlt->st", one[:, :-1], one[:, 1:]), one[:, 0].sum(axis=0)]

    def lse(a, axis):
        top = a.max(axis=axis, keepdims=True)
        return (top + np.log(np.exp(a - top).sum(axis=axis, keepdims=True))).squeeze(axis)

    for t in range(1, steps + 1):
        emit, move, start = theta[0], theta[1] + barred, theta[2] + no_start
        e = (xb @ emit).reshape(n, length, 3)
        f, g = np.empty((length, n, 3)), np.zeros((length, n, 3))
        f[0] = start + e[:, 0]
        for i in range(1, length):
            f[i] = lse(f[i - 1][:, :, None] + move, 1) + e[:, i]
        for i in range(length - 2, -1, -1):
            g[i] = lse(move[None] + (e[:, i + 1] + g[i + 1])[:, None, :], 2)
        z = lse(f[-1], 1)
        single = np.exp(f + g - z[None, :, None])
        pairs = np.zeros((3, 3))
        for i in range(length - 1):
            pairs += np.exp(f[i][:, :, None] + move + (e[:, i + 1] + g[i + 1])[:, None, :] - z[:, None, None]).sum(axis=0)
        mean = [xb.T @ single.transpose(1, 0, 2).reshape(n * length, 3), pairs, single[0].sum(axis=0)]
        for j in range(3):
            grad = (goal[j] - mean[j]) / n - l2 * theta[j]
            m[j] = 0.9 * m[j] + 0.1 * grad
            v[j] = 0.99 * v[j] + 0.01 * grad * grad
            theta[j] = theta[j] + rate * (m[j] / (1 - 0.9**t)) / (np.sqrt(v[j] / (1 - 0.99**t)) + 1e-8)
    return Field(theta[0].astype(np.float32), theta[1] + barred, theta[2] + no_start)


_ALNUM = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789"


def _drawn(rng: np.random.Generator, chars: str, low: int, high: int) -> str:
    return "".join(chars[i] for i in rng.integers(0, len(chars), rng.integers(low, high + 1)))


def made_secret(rng: np.random.Generator) -> tuple[str, str, str]:
    """What stands before a made-up secret, the secret, what stands after it."""
    letters = _ALNUM[26:52]
    kind = rng.integers(0, 8)
    if kind == 0:
        value = _drawn(rng, _ALNUM, 18, 64)
    elif kind == 1:
        value = _drawn(rng, _ALNUM + "+/", 22, 88) + "=" * int(rng.integers(0, 3))
    elif kind == 2:
        value = _drawn(rng, letters, 2, 5) + str(rng.choice(["_", "-"])) + _drawn(rng, _ALNUM, 18, 48)
    elif kind == 3:
        value = _drawn(rng, "0123456789ABCDEF", 24, 64)
    elif kind == 4:
        value = ".".join(_drawn(rng, _ALNUM + "-_", 16, 60) for _ in range(3))
    elif kind == 5:
        value = _drawn(rng, "0123456789abcdef", 32, 64)
    elif kind == 6:
        value = _drawn(rng, _ALNUM[:26] + _ALNUM[52:], 20, 40)
    else:
        value = "\n".join([_drawn(rng, _ALNUM + "+/", 64, 64) for _ in range(rng.integers(2, 5))] + [_drawn(rng, _ALNUM + "+/", 10, 60) + "="])
        return "-----BEGIN KEY-----\n", value, "\n-----END KEY-----"
    before, after = [("", ""), ("", "."), ("", ","), ('"', '"'), ("'", "'"), ("(", ")"), ("key=", ""), ("password: ", ""), ("secret is ", ""), ("Bearer ", ""), ("auth: ", ""), ("token ", ""), ("use ", ""), ("id ", "")][rng.integers(0, 14)]
    return before, value, after


def look_alike(rng: np.random.Generator) -> str:
    """A word or some with digits or of unusual form that is no secret."""
    letters, digits = _ALNUM[26:52], _ALNUM[52:]
    word = _drawn(rng, letters, 3, 9)
    forms = [
        lambda: f"{word}.{_drawn(rng, digits, 1, 4)}@{_drawn(rng, letters, 3, 8)}{_drawn(rng, digits, 0, 1)}.example.com",
        lambda: f"https://{word}.example.com/{_drawn(rng, letters, 3, 10)}/{_drawn(rng, digits, 1, 9)}?{word}={_drawn(rng, digits, 1, 5)}",
        lambda: f"20{_drawn(rng, digits, 2, 2)}-{_drawn(rng, digits, 2, 2)}-{_drawn(rng, digits, 2, 2)}T{_drawn(rng, digits, 2, 2)}:{_drawn(rng, digits, 2, 2)}:00Z",
        lambda: _drawn(rng, digits, 5, 24),
        lambda: f"+{_drawn(rng, digits, 2, 2)}-{_drawn(rng, digits, 3, 3)}-{_drawn(rng, digits, 4, 8)}",
        lambda: f"{word}-{_drawn(rng, digits, 1, 2)}.{_drawn(rng, digits, 1, 2)}.{_drawn(rng, digits, 1, 3)}",
        lambda: f"{word}_{_drawn(rng, letters, 3, 9)}_{_drawn(rng, letters, 2, 9)}",
        lambda: "".join(_drawn(rng, letters, 3, 8).title() for _ in range(rng.integers(2, 5))),
        lambda: _drawn(rng, letters + _ALNUM[:26], 1, 1) * int(rng.integers(8, 60)),
        lambda: f"/{word}/{_drawn(rng, letters, 3, 8)}{_drawn(rng, digits, 1, 2)}/{_drawn(rng, letters, 3, 8)}.txt",
        lambda: _drawn(rng, _ALNUM[:26], 8, 20),
        lambda: _drawn(rng, letters, 14, 30),
        lambda: f"{word}=" + _drawn(rng, letters, 3, 9),
        lambda: _drawn(rng, letters, 2, 3) + "," + _drawn(rng, digits, 1, 3) + "." + _drawn(rng, digits, 2, 2) + "$",
        lambda: f"the {word} token is {_drawn(rng, letters, 3, 9)}",
        lambda: f"{word}" + "#" * int(rng.integers(1, 6)) + "&&&",
        lambda: _drawn(rng, _ALNUM, 3, 8),
    ]
    return forms[rng.integers(0, len(forms))]()


def planted(text: bytes, rng: np.random.Generator) -> tuple[bytes, list[tuple[int, int]]]:
    """The text with made-up secrets and look-alikes between its words; the secrets' places in bytes."""
    start, _ = tx.spans(np.append(tx.SPACE[np.frombuffer(text, np.uint8)], True))
    places = np.sort(rng.choice(start, min(len(start), 2 + len(start) // 60), replace=False)) if len(start) else np.zeros(0, np.int64)
    out, at, size, spans = [], 0, 0, []
    for i, place in enumerate(places.tolist()):
        if i % 2:
            before, value, after = "", " ".join(look_alike(rng) for _ in range(rng.integers(1, 5))), ""
        else:
            before, value, after = made_secret(rng)
            first = size + place - at + len(before)
            spans.append((first, first + len(value)))
        piece = text[at:place] + f"{before}{value}{after} ".encode()
        out.append(piece)
        size += len(piece)
        at = place
    return b"".join([*out, text[at:]]), spans


#: Features that stand for the patterns' own marks: long and all but hexadecimal, the access mark, the keyword by itself and near.
_MARKS = [6 + 4, 6 + 8, 6 + 9, 6 + 13, N_SHAPE, N_SHAPE + 1, N_SHAPE + 2]


def training_windows(texts: list[bytes], half: int = 7, others: int = 4, most: int = 4000, seed: int = 5) -> tuple[np.ndarray, np.ndarray]:
    """Windows of words around secrets - the patterns' matches and planted ones -, around words that look alike and around any words; tags of the words. A third of them at most holds secrets that the patterns find."""
    rng = np.random.default_rng(seed)
    kept: dict[str, list] = {"pattern": [], "planted": [], "other": []}
    share = {"pattern": most // 6, "planted": most // 3, "other": most - most // 6 - most // 3}
    for number, text in enumerate(texts):
        if all(len(kept[k]) >= share[k] for k in ("planted", "other")):
            break
        for with_planted in (False, True):
            raw, spans = planted(text, rng) if with_planted else (text, [])
            w, x = emissions_input([raw])
            if len(w) < 2 * half + 1:
                continue
            y, own = np.zeros(len(w), dtype=np.int8), np.zeros(len(w), dtype=bool)
            decoded = raw.decode("utf-8", "replace")
            plain = len(decoded) == len(raw)
            found = [(secret, end) if plain else (len(decoded[:secret].encode()), len(decoded[:end].encode())) for _, _, end, secret in base_spans(decoded)]
            for a, b in [*found, *spans]:
                first, last = np.searchsorted(w.start, a, side="right") - 1, np.searchsorted(w.start, b - 1, side="right") - 1
                y[first : last + 1] = I
                y[first] = B
                own[first] = (a, b) in spans
            alike = np.flatnonzero((y == O) & ((x[:, 21] > 0) | (x[:, 15] > 0) | (x[:, 23] > 0) | (x[:, 3:6].sum(axis=1) > 0)))
            picks = {"pattern": np.flatnonzero((y == B) & ~own), "planted": np.flatnonzero((y == B) & own), "other": np.concatenate([rng.permutation(alike)[:others], rng.integers(0, len(w), 2)])}
            if with_planted and number % 2:
                x[:, _MARKS] = 0
            for kind, centres in picks.items():
                for c in centres.tolist()[: share[kind] - len(kept[kind])]:
                    a = min(max(0, c - half), len(w) - 2 * half - 1)
                    kept[kind].append((x[a : a + 2 * half + 1].copy(), y[a : a + 2 * half + 1].copy()))
    windows = [pair for kind in kept.values() for pair in kind]
    if not windows:
        return np.zeros((0, 2 * half + 1, N_FEATURES), np.float32), np.zeros((0, 2 * half + 1), np.int8)
    y = np.stack([b for _, b in windows])
    y[:, 0][y[:, 0] == I] = B
    return np.stack([a for a, _ in windows]), y


def train(docs: DataFrame, bound: int = 4000, most: int = 4000, most_bytes: int = 16 << 20, margin: float = 2.0) -> Field | None:
    """Fit on at most ``bound`` documents of ``most_bytes`` in all and ``most`` windows of them, in one task that gets no more than these."""
    near = sampled(raw_text(docs), bound, most_bytes)

    def run(key: tuple[pa.Scalar, ...], table: pa.Table) -> pa.Table:
        x, y = training_windows(sorted(table.column("text").to_pylist(), key=lambda t: hashlib.sha256(t).digest()), most=most)
        if not (y == B).any():
            return pa.table({"emit": pa.array([], pa.binary()), "move": pa.array([], pa.binary()), "start": pa.array([], pa.binary())})
        f = fit(x, y)
        f.emit[-1, [B, I]] -= margin
        return pa.table({"emit": [f.emit.tobytes()], "move": [f.move.tobytes()], "start": [f.start.tobytes()]})

    fitted = near.select("text").groupBy(F.lit(1).alias("one")).applyInArrow(run, "emit binary, move binary, start binary").collect()
    if not fitted:
        return None
    return Field(np.frombuffer(bytes(fitted[0]["emit"]), np.float32).reshape(-1, 3), np.frombuffer(bytes(fitted[0]["move"])).reshape(3, 3), np.frombuffer(bytes(fitted[0]["start"])))


# --- scanning --------------------------------------------------------------------


def scanned(texts: list[bytes], field: Field | None) -> list[list[tuple[int, int, int, int]]]:
    """Spans (start, kind number, end, start of the secret itself) of each text, sorted."""
    out: list[list[tuple[int, int, int, int]]] = []
    for lo, hi in tx.chunks(texts):
        part = texts[lo:hi]
        w, x = emissions_input(part)
        a, b = tx.spans(~_HEX[w.buf])
        long = a[b - a >= 24]
        has_hex = np.zeros(len(part), dtype=bool)
        has_hex[np.searchsorted(w.at, long, side="right") - 1] = True
        tags = field.tags(x, w.first) if field is not None else np.zeros(len(w), np.int8)
        begins = np.flatnonzero(tags == B)
        owner = np.searchsorted(w.first, begins, side="right") - 1
        tagged: dict[int, list[int]] = {}
        for d, i in zip(owner.tolist(), begins.tolist(), strict=True):
            tagged.setdefault(d, []).append(i)
        for d, text in enumerate(part):
            if not (has_hex[d] or d in tagged or may_match(text)):
                out.append([])
                continue
            decoded = text.decode("utf-8", "replace")
            found = base_spans(decoded)
            for i in tagged.get(d, ()):
                last = i
                while last + 1 < w.first[d + 1] and tags[last + 1] == I:
                    last += 1
                s, t = int(w.start[i] - w.at[d]), int(w.end[last] - w.at[d])
                while s < t and not _SECRET[text[s]]:
                    s += 1
                while t > s and not _SECRET[text[t - 1]]:
                    t -= 1
                if len(decoded) != len(text):
                    s, t = len(text[:s].decode("utf-8", "replace")), len(text[:t].decode("utf-8", "replace"))
                if t > s and not any(f[0] < t and s < f[2] for f in found if f[1] < 3):
                    found.append((s, 3, t, s))
            out.append(sorted(found))
    return out


def _text(spans: list[tuple[int, int, int, int]]) -> str:
    return ",".join(f"{KINDS[k]}:{s}:{e}" for s, k, e, _ in spans)


SCHEMA = "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string, n_field long"


def scan(docs: DataFrame, field: Field | None) -> DataFrame:
    """SCHEMA of every document."""
    sent = docs.sparkSession.sparkContext.broadcast(field)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = scanned(batch.column("text").to_pylist(), sent.value)
            tx.relax()
            base = [[s for s in f if s[1] < 3] for f in found]
            n = [pa.array([sum(s[1] == k for s in f) for f in found], pa.int64()) for k in range(4)]
            sha = pa.array([hashlib.sha256(_text(f).encode()).hexdigest() for f in base], pa.string())
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *n[:3], sha, pa.array([_text(f) for f in found], pa.string()), n[3]], names=[c.split()[0] for c in SCHEMA.split(", ")])

    return raw_text(docs).mapInArrow(run, SCHEMA)


def masked(docs: DataFrame, field: Field | None) -> DataFrame:
    """docs with every secret in ``text`` replaced by MASK (of an assignment, its value); ``n_chars`` follows where it is a column."""
    sent = docs.sparkSession.sparkContext.broadcast(field)
    docs_columns = list(docs.columns)
    place, with_size = docs_columns.index("text"), "n_chars" in docs_columns
    plain = docs.toDF(*(f"c{i}" for i in range(len(docs_columns))))  # names may be any

    def hide(text: bytes, spans: list[tuple[int, int, int, int]]) -> str:
        s, out, at = text.decode("utf-8", "replace"), [], 0
        for start, _, end, secret in spans:
            secret = max(secret, at)
            if end > secret:
                out += [s[at:secret], MASK]
                at = end
        return "".join([*out, s[at:]])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            column = batch.column(place)
            raw = column.cast(pa.binary()).to_pylist()
            known = [t or b"" for t in raw]
            found = scanned(known, sent.value)
            tx.relax()
            new = [None if r is None else hide(t, f) if f else t.decode("utf-8", "replace") for r, t, f in zip(raw, known, found, strict=True)]
            arrays = list(batch.columns)
            arrays[place] = pa.array(new, column.type)
            if with_size:
                j = docs_columns.index("n_chars")
                old = arrays[j].to_pylist()
                arrays[j] = pa.array([len(t) if f and t is not None else o for t, f, o in zip(new, found, old, strict=True)], arrays[j].type)
            yield pa.RecordBatch.from_arrays(arrays, schema=batch.schema)

    return plain.mapInArrow(run, plain.schema).toDF(*docs_columns)
