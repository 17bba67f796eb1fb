"""Vectorised words, word hashes and word shingles over the bytes of many texts.

Words are runs of bytes other than 0x20 and 0x09-0x0D. A hash is 64 bits: a polynomial
in an odd base modulo 2**64 over table values of the bytes, taken from prefix sums, then
finalised with the length. It depends on the bytes alone, so all tasks agree.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

U64 = np.uint64
BASE = 0x9E3779B97F4A7C15
STEP = 0xD1342543DE82EF95
PIECE = 1 << 20

_white = np.zeros(256, dtype=bool)
_white[[9, 10, 11, 12, 13, 32]] = True
#: Byte maps applied before words are cut: A-Z to a-z, and this with ASCII signs as blanks.
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
LETTERS = LOWER.copy()
LETTERS[[b for b in range(128) if not chr(b).isalnum()]] = 32


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser of 64-bit integers (multiply and shift)."""
    x = x ^ (x >> U64(30))
    x = x * U64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> U64(27))
    x = x * U64(0x94D049BB133111EB)
    return x ^ (x >> U64(31))


_byte = mix(np.arange(1, 257, dtype=np.uint64))
_powers: dict[int, np.ndarray] = {}


def powers(base: int, n: int) -> np.ndarray:
    """base**0 .. base**(n-1) modulo 2**64."""
    held = _powers.get(base)
    if held is None or len(held) < n:
        m = max(n, PIECE + 4096)
        held = np.full(m, base, dtype=np.uint64)
        held[0] = 1
        held = np.cumprod(held)
        if m <= 4 * PIECE:
            _powers[base] = held
    return held[:n]


INVERSE = pow(BASE, -1, 1 << 64)


@dataclass
class Words:
    """`data`: the bytes hashed; `start`, `end`: byte range of each word; `first[i]:first[i+1]`: words of text i."""

    data: np.ndarray
    start: np.ndarray
    end: np.ndarray
    first: np.ndarray
    hash: np.ndarray

    @property
    def counts(self) -> np.ndarray:
        return np.diff(self.first)

    def owner(self) -> np.ndarray:
        return np.repeat(np.arange(len(self.first) - 1), self.counts)


def bounds(d: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    inside = ~_white[d]
    begin, last = inside.copy(), inside.copy()
    if len(d):
        begin[1:] &= ~inside[:-1]
        last[:-1] &= ~inside[1:]
        at = off[:-1][off[:-1] < len(d)]
        begin[at] = inside[at]
        at = off[1:][off[1:] > 0] - 1
        last[at] = inside[at]
    start = np.flatnonzero(begin)
    return start, np.flatnonzero(last) + 1, np.searchsorted(start, off)


def span_hash(d: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """Hash of each byte range; ranges ascend and don't overlap."""
    h = np.empty(len(start), dtype=np.uint64)
    lo = 0
    while lo < len(start):
        hi = max(lo + 1, int(np.searchsorted(end, start[lo] + PIECE, side="right")))
        a, b = start[lo], end[hi - 1]
        terms = _byte[d[a:b]]
        terms *= powers(BASE, b - a)
        sums = np.zeros(b - a + 1, dtype=np.uint64)
        np.cumsum(terms, out=sums[1:])
        s, e = start[lo:hi] - a, end[lo:hi] - a
        raw = (sums[e] - sums[s]) * powers(INVERSE, b - a)[s]
        h[lo:hi] = mix(raw + (e - s).astype(np.uint64) * U64(STEP))
        lo = hi
    return h


def words(data: np.ndarray, offsets: np.ndarray, fold: np.ndarray | None = None, hashes: bool = True) -> Words:
    """Words of the texts data[offsets[i]:offsets[i+1]]; `fold` maps bytes first."""
    d = data[offsets[0] : offsets[-1]]
    if fold is not None:
        d = fold[d]
    start, end, first = bounds(d, offsets - offsets[0])
    h = span_hash(d, start, end) if hashes else np.zeros(0, np.uint64)
    return Words(d, start, end, first, h)


def windows(w: Words, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Hash of each run of k words within a text, and the index of its first word."""
    n = len(w.hash) - k + 1
    if n <= 0:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64)
    total = np.zeros(n, dtype=np.uint64)
    for j, p in enumerate(powers(STEP, k)):
        total += w.hash[j : j + n] * p
    ok = np.ones(n, dtype=bool)
    for b in range(1, k):  # windows that would cross into the next text
        at = w.first[1:-1] - b
        ok[at[(at >= 0) & (at < n)]] = False
    at = np.flatnonzero(ok)
    return mix(total[at] + U64(k)), at


def set_of_text(h: np.ndarray, k: int, shingles: np.ndarray) -> np.ndarray:
    """Sorted distinct shingle hashes of one text: `shingles`, or the whole sequence where it has fewer than k words."""
    if len(h) >= k:
        return np.unique(shingles)
    if not len(h):
        return np.zeros(0, np.uint64)
    return mix((h * powers(STEP, len(h))).sum(dtype=np.uint64, keepdims=True) + U64(len(h)))


def sets(w: Words, k: int):
    """Per text, its sorted distinct shingle hashes (see set_of_text)."""
    h, at = windows(w, k)
    cut = np.searchsorted(at, w.first)
    for i in range(len(w.first) - 1):
        yield set_of_text(w.hash[w.first[i] : w.first[i + 1]], k, h[cut[i] : cut[i + 1]])
