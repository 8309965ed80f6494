"""Vectorised text primitives shared by the operators (numpy over UTF-8 bytes).

Documents are handled as bytes objects; a *chunk* is a run of whole documents
joined by newlines, so that a few megabytes are processed by each numpy call.
Substring hashes are polynomials modulo the prime 2**61 - 1 in a random base:
prefix sums of values times powers of the base, so the hash of any substring is
one subtraction and one product.  Two different strings of up to n values share
one for at most n of the 2**61 bases, whatever their structure (a power of two
as the modulus would let structured strings meet in every base).
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np

U = np.uint64
_C1, _C2, _C3 = U(0x9E3779B97F4A7C15), U(0xBF58476D1CE4E5B9), U(0x94D049BB133111EB)
PRIME = (1 << 61) - 1
_P = U(PRIME)
BASE = 0x13F9E28C6B5A70D7 % PRIME
INVERSE = pow(BASE, -1, PRIME)

SPACE = np.zeros(256, dtype=bool)
SPACE[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32


def mix(x: np.ndarray) -> np.ndarray:
    """Bijective finaliser on uint64 (new array)."""
    x = x ^ (x >> U(30))
    x *= _C2
    x ^= x >> U(27)
    x *= _C3
    x ^= x >> U(31)
    return x


#: Values that are worked on at once, so that what lies between two steps stays in the processor's cache.
STRIP = 1 << 14


def _strips(n: int) -> Iterator[slice]:
    return (slice(i, min(i + STRIP, n)) for i in range(0, n, STRIP))


def _fold(x: np.ndarray) -> np.ndarray:
    """x modulo PRIME up to one more PRIME: below 2**61 + 8."""
    return (x & _P) + (x >> U(61))


def _reduced(x: np.ndarray) -> np.ndarray:
    """x modulo PRIME, for x below 2**63."""
    x = _fold(x)
    x -= (x >= _P) * _P
    return x


def times(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """a * b modulo PRIME, for a and b below PRIME."""
    low, mid = U((1 << 31) - 1), U((1 << 30) - 1)
    a1, a0, b1, b0 = a >> U(31), a & low, b >> U(31), b & low
    cross = a1 * b0
    cross += a0 * b1
    a1 *= b1
    a1 <<= U(1)
    a1 += cross >> U(30)
    cross &= mid
    cross <<= U(31)
    a1 += cross
    a0 *= b0
    a1 += a0
    return _reduced(a1)


_powers: tuple[np.ndarray, np.ndarray] = (np.ones(1, U), np.ones(1, U))


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """BASE**i and BASE**-i modulo PRIME for i < n, grown on demand; kept up to a few million."""
    global _powers
    if len(_powers[0]) >= n:
        return _powers
    both = []
    for base, x in zip((BASE, INVERSE), _powers, strict=True):
        while len(x) < n:
            x = np.concatenate((x, times(x, U(pow(base, len(x), PRIME)))))
        both.append(x)
    if n <= 1 << 22:
        _powers = (both[0], both[1])
    return both[0], both[1]


class Prefix:
    """Substring hashes of one sequence of bytes or uint64 values, whose terms are summed up in two halves that cannot overflow."""

    def __init__(self, values: np.ndarray):
        n = len(values)
        forward, self.back = powers(n + 1)
        small = values.dtype == np.uint8 and n <= 1 << 24  # the sums stay below 2**24 * 2**8 * 2**31
        self.shift = U(31 if small else 30)
        self.high, self.low = np.zeros(n + 1, dtype=U), np.zeros(n + 1, dtype=U)
        lower = (U(1) << self.shift) - U(1)
        high = low = U(0)
        for part in _strips(n):
            v, f, out = values[part].astype(U), forward[part], slice(part.start + 1, part.stop + 1)
            if values.dtype == np.uint8:
                v += U(1)
            if small:
                over, under = f >> self.shift, f & lower
                over *= v
                under *= v
            else:
                v = times(_reduced(v), f)
                over, under = v >> self.shift, v & lower
            over[0] += high
            under[0] += low
            np.cumsum(over, out=self.high[out])
            np.cumsum(under, out=self.low[out])
            high, low = self.high[part.stop], self.low[part.stop]

    def of(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        """Hashes of values[start:end]."""
        out = np.empty(len(start), dtype=U)
        up, rest = self.shift, U(61) - self.shift
        for part in _strips(len(start)):
            a, b = start[part], end[part]
            high, low = _reduced(self.high[b] - self.high[a]), self.low[b] - self.low[a]
            turned = (high & ((U(1) << rest) - U(1))) << up
            turned += high >> rest
            turned += _fold(low)
            out[part] = mix(times(_reduced(turned), self.back[a]))
        return out


def grams(values: np.ndarray, width: int) -> np.ndarray:
    """A hash of each ``width`` neighbouring values, by joining halves; n - width + 1 of them. Up to eight bytes are told apart exactly."""
    packed = values.dtype == np.uint8 and width <= 8

    def join(a: np.ndarray, b: np.ndarray, size: int) -> np.ndarray:
        return a | (b << U(8 * size)) if packed else mix(a * _C1 + b)

    n = max(0, len(values) - width + 1)
    out = np.empty(n, dtype=U)
    for part in _strips(n):
        v = values[part.start : part.stop + width - 1].astype(U)
        one = v if packed else mix(v + _C1)
        h, size = one, 1
        for bit in bin(width)[3:]:
            h, size = join(h[:-size], h[size:], size), 2 * size
            if bit == "1":
                h, size = join(h[:-1], one[size:], size), size + 1
        out[part] = mix(h) if packed else h
    return out


def same_bytes(a: np.ndarray, at: np.ndarray, b: np.ndarray, to: np.ndarray, size: np.ndarray) -> np.ndarray:
    """Whether a[at:at + size] equals b[to:to + size], for each of the (not empty) places."""
    if not len(size):
        return np.zeros(0, dtype=bool)
    first = np.cumsum(size) - size
    step = np.arange(int(first[-1] + size[-1]))
    return np.logical_and.reduceat(a[np.repeat(at - first, size) + step] == b[np.repeat(to - first, size) + step], first)


def relax() -> None:
    """Give freed memory back to the system: worker processes are kept between tasks, and allocators hold on to what large arrays used."""
    import ctypes

    import pyarrow as pa

    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):
        pass  # another C library


def chunks(texts: Sequence[bytes], limit: int = 1 << 20) -> Iterator[tuple[int, int]]:
    """Ranges of documents of about ``limit`` bytes, one document at least."""
    start = total = 0
    for i, text in enumerate(texts):
        total += len(text) + 1
        if total >= limit:
            yield start, i + 1
            start, total = i + 1, 0
    if start < len(texts):
        yield start, len(texts)


def joined(texts: Sequence[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """The chunk's bytes, each document followed by a newline, and where documents begin (with the end)."""
    buf = np.frombuffer(b"\n".join([*texts, b""]), dtype=np.uint8)
    at = np.zeros(len(texts) + 1, dtype=np.int64)
    np.cumsum(np.fromiter((len(t) + 1 for t in texts), dtype=np.int64, count=len(texts)), out=at[1:])
    return buf, at


def spans(space: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends of the runs of False; the last element must be True."""
    if not len(space):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    edge = np.flatnonzero(space[1:] != space[:-1]) + 1
    if not space[0]:
        edge = np.concatenate(([0], edge))
    return edge[0::2], edge[1::2]


class Words:
    """Words ``[^\\x20\\x09-\\x0D]+`` of a chunk, with 64-bit hashes."""

    def __init__(self, texts: Sequence[bytes], lower: bool = False, hashed: bool = True):
        self.buf, self.at = joined(texts)
        self.start, self.end = spans(SPACE[self.buf])
        #: first word of each document, with the end
        self.first = np.searchsorted(self.start, self.at)
        self.prefix = Prefix(LOWER[self.buf] if lower else self.buf) if hashed else None
        self.hash = self.prefix.of(self.start, self.end) if hashed else None

    def __len__(self) -> int:
        return len(self.start)

    def counts(self) -> np.ndarray:
        return np.diff(self.first)

    def doc(self) -> np.ndarray:
        """The document (in the chunk) of each word."""
        return np.repeat(np.arange(len(self.at) - 1), self.counts())

    def per_doc(self, mask: np.ndarray) -> np.ndarray:
        """Number of true bytes in each document."""
        total = np.zeros(len(mask) + 1, dtype=np.int64)
        np.cumsum(mask, out=total[1:])
        return total[self.at[1:]] - total[self.at[:-1]]


def group_sums(values: np.ndarray, first: np.ndarray) -> np.ndarray:
    """Sums of values[first[i]:first[i+1]], along axis 0; empty groups are 0."""
    total = np.zeros((len(values) + 1, *values.shape[1:]), dtype=np.float64 if values.dtype.kind == "f" else np.int64)
    np.cumsum(values, axis=0, out=total[1:])
    return total[first[1:]] - total[first[:-1]]


def within(first: np.ndarray, n: int, width: int) -> np.ndarray:
    """True where a window of ``width`` items begins and lies in one group; groups are first[i]:first[i+1] of n items."""
    left = np.repeat(first[1:], np.diff(first)) - np.arange(n)
    return left >= width


def covered(start: np.ndarray, width: int, n: int) -> np.ndarray:
    """Which of n places lie in a window [s, s + width)."""
    steps = np.zeros(n + 1, dtype=np.int32)
    np.add.at(steps, start, 1) if len(start) < 64 else steps.__iadd__(np.bincount(start, minlength=n + 1).astype(np.int32))
    np.subtract.at(steps, start + width, 1) if len(start) < 64 else steps.__isub__(np.bincount(start + width, minlength=n + 1).astype(np.int32))
    return np.cumsum(steps[:n]) > 0
