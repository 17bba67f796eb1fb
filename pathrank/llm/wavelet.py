"""Wavelet matrix: a sequence of token ids as bit-planes with rank and select, in one blob.

Plane j holds bit (levels - 1 - j) of every id in the order left by the planes above:
ids with a 0 come first, each part in its earlier order. The planes are compressed in
blocks, and a directory holds the ones before each block, so that access, counting and
occurrence lookup unpack one block per plane and step.
"""

from __future__ import annotations

import struct

import numpy as np
import zstandard

MAGIC = b"TWM1"
HEADER = struct.Struct("<4sBxxxQII")  # magic, levels, length, block bytes, blocks a plane


def build(ids: np.ndarray, levels: int, block: int = 1 << 15, level: int = 1) -> bytes:
    """The blob of `ids` (unsigned, below 2**levels)."""
    n = len(ids)
    a = ids.astype(np.uint16 if levels <= 16 else np.uint32)
    blocks = max(1, -(-((n + 7) // 8) // block))
    squeeze = zstandard.ZstdCompressor(level=level)
    zeros, ones, sizes, body = [], [], [], []
    for j in range(levels):
        bit = (a >> (levels - 1 - j) & 1).astype(bool)
        packed = np.packbits(bit, bitorder="little")
        before = 0
        for k in range(blocks):
            part = packed[k * block : (k + 1) * block]
            ones.append(before)
            before += int(np.count_nonzero(bit[8 * k * block : 8 * (k + 1) * block]))
            body.append(squeeze.compress(part.tobytes()))
            sizes.append(len(body[-1]))
        zeros.append(n - before)
        a = np.concatenate((a[~bit], a[bit]))
    head = HEADER.pack(MAGIC, levels, n, block, blocks)
    return b"".join([head, np.array(zeros, "<u8").tobytes(), np.array(ones, "<u8").tobytes(), np.array(sizes, "<u4").tobytes(), *body])


class WaveletMatrix:
    """Reads a blob; blocks are unpacked when asked for and the last ones are kept."""

    def __init__(self, blob: bytes, keep: int = 64):
        magic, self.levels, self.n, self.block, self.blocks = HEADER.unpack_from(blob)
        if magic != MAGIC:
            raise ValueError("not a wavelet matrix")
        at, cells = HEADER.size, self.levels * self.blocks
        self.zeros = np.frombuffer(blob, "<u8", self.levels, at).astype(np.int64)
        self.ones = np.frombuffer(blob, "<u8", cells, at + 8 * self.levels).astype(np.int64).reshape(self.levels, self.blocks)
        sizes = np.frombuffer(blob, "<u4", cells, at + 8 * (self.levels + cells))
        self.at = at + 8 * (self.levels + cells) + 4 * cells + np.concatenate(([0], np.cumsum(sizes, dtype=np.int64)))
        self.blob, self.keep, self.held = blob, keep, {}
        self.unpacker = zstandard.ZstdDecompressor()

    def __len__(self) -> int:
        return self.n

    def _bits(self, j: int, k: int) -> np.ndarray:
        key = j * self.blocks + k
        if key not in self.held:
            if len(self.held) >= self.keep:
                self.held.pop(next(iter(self.held)))
            raw = self.unpacker.decompress(self.blob[self.at[key] : self.at[key + 1]])
            here = min(8 * self.block, self.n - 8 * self.block * k)
            self.held[key] = np.unpackbits(np.frombuffer(raw, np.uint8), bitorder="little", count=max(0, here))
        return self.held[key]

    def _rank(self, j: int, i: int) -> int:
        """Ones of plane j before position i."""
        k = min(i // (8 * self.block), self.blocks - 1)
        return int(self.ones[j, k]) + int(np.count_nonzero(self._bits(j, k)[: i - 8 * self.block * k]))

    def _select(self, j: int, bit: int, k: int) -> int:
        """Position of the k-th (from 0) `bit` in plane j."""
        start = 8 * self.block * np.arange(self.blocks)
        before = self.ones[j] if bit else start - self.ones[j]
        b = int(np.searchsorted(before, k, side="right")) - 1
        return int(start[b]) + int(np.flatnonzero(self._bits(j, b) == bit)[k - int(before[b])])

    def access(self, i: int) -> int:
        """The id at position i."""
        if not 0 <= i < self.n:
            raise IndexError(i)
        out = 0
        for j in range(self.levels):
            k = i // (8 * self.block)
            bit = int(self._bits(j, k)[i - 8 * self.block * k])
            r = self._rank(j, i)
            i = int(self.zeros[j]) + r if bit else i - r
            out = out << 1 | bit
        return out

    def _range(self, token: int, i: int) -> tuple[int, int]:
        lo, hi = 0, i
        for j in range(self.levels):
            a, b = self._rank(j, lo), self._rank(j, hi)
            z = int(self.zeros[j])
            lo, hi = (z + a, z + b) if token >> (self.levels - 1 - j) & 1 else (lo - a, hi - b)
        return lo, hi

    def count(self, token: int, i: int | None = None) -> int:
        """Occurrences of `token` before position i (default: in all)."""
        if not 0 <= token < 1 << self.levels:
            return 0
        lo, hi = self._range(token, self.n if i is None else i)
        return hi - lo

    def locate(self, token: int, k: int) -> int:
        """Position of the k-th (from 0) occurrence of `token`."""
        lo, hi = self._range(token, self.n)
        if not 0 <= k < hi - lo:
            raise IndexError(k)
        at = lo + k
        for j in reversed(range(self.levels)):
            bit = token >> (self.levels - 1 - j) & 1
            at = self._select(j, bit, at - int(self.zeros[j]) if bit else at)
        return at

    def all(self) -> np.ndarray:
        """Every id in order, put together from the lowest plane up."""
        kind = np.uint16 if self.levels <= 16 else np.uint32
        value = np.zeros(self.n, dtype=kind)
        for j in reversed(range(self.levels)):
            raw = b"".join(self.unpacker.decompress(self.blob[self.at[c] : self.at[c + 1]]) for c in range(j * self.blocks, (j + 1) * self.blocks))
            bit = np.unpackbits(np.frombuffer(raw, np.uint8), bitorder="little", count=self.n).view(bool)
            z = int(self.zeros[j])
            up = np.empty(self.n, dtype=kind)
            up[~bit] = value[:z]
            up[bit] = value[z:] | kind(1 << (self.levels - 1 - j))
            value = up
        return value
