"""Benchmark decontamination: item-sized SimHash windows, multi-index lookup, exact check.

An item-sized window can reach the similarity only if it shares a shingle with the item, so
windows are laid where a shingle of an item occurs, aligned with its place in the item.
Each window gets a SimHash fingerprint of its weighted shingles, and the multi-index names
the items of its size within the radius, whichever item laid the window. Item fingerprints
are cut into blocks; a fingerprint within the radius agrees with the item's on some block up
to radius // blocks bits, so looking up all such block values finds every item within the
radius. What is found is checked by the exact weighted Jaccard similarity of the shingles.

The radius: at a similarity of 0.8 the vectors of weights lie about 27 degrees apart, so a bit
differs with a chance of 0.15 and more than 24 of 64 bits with one of about 4 in a million;
tests measure it for items of few and of many shingles.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernels as K
from .shared import slices, text_bytes, tidied

U64 = np.uint64
FOUND = "bigint, item_id bigint, start_word bigint, n_words bigint, hamming bigint, similarity double"


def shingle_weights(h: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingle hashes of a run of word hashes, and how often each occurs; a run under k words is one shingle."""
    n = len(h) - k + 1
    if n <= 0:
        return K.set_of_text(h, k, h[:0]), np.ones(min(1, len(h)))
    w = K.Words(h, h, h, np.array([0, len(h)]), h)
    values, counts = np.unique(K.windows(w, k)[0], return_counts=True)
    return values, counts.astype(float)


def simhash(values: np.ndarray, weights: np.ndarray) -> int:
    """64-bit fingerprint: the sign of the weighted vote of the hashes' bits."""
    bits = np.unpackbits(values.astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
    vote = weights @ (2.0 * bits - 1.0)
    return int(np.packbits(vote > 0, bitorder="little").view("<u8")[0])


def weighted_similarity(a: tuple[np.ndarray, np.ndarray], b: tuple[np.ndarray, np.ndarray]) -> float:
    """Weighted Jaccard: sum of the smaller weights over sum of the larger ones."""
    _, i, j = np.intersect1d(a[0], b[0], assume_unique=True, return_indices=True)
    low = float(np.minimum(a[1][i], b[1][j]).sum())
    return low / (float(a[1].sum() + b[1].sum()) - low) if len(a[0]) and len(b[0]) else 0.0


class MultiIndex:
    """Fingerprints by the values of their blocks; near() gives every one within `radius` bits."""

    def __init__(self, prints: list[int], radius: int, blocks: int = 8):
        self.prints, self.radius, self.blocks, self.width = prints, radius, blocks, 64 // blocks
        self.tables: list[dict[int, list[int]]] = [{} for _ in range(blocks)]
        for i, p in enumerate(prints):
            for j in range(blocks):
                self.tables[j].setdefault(self.block(p, j), []).append(i)
        within = radius // blocks
        self.flips = [sum(1 << b for b in c) for r in range(within + 1) for c in combinations(range(self.width), r)]
        self.known: dict[tuple[int, int], list[int]] = {}

    def block(self, p: int, j: int) -> int:
        return p >> (j * self.width) & ((1 << self.width) - 1)

    def near(self, p: int) -> set[int]:
        found: set[int] = set()
        for j in range(self.blocks):
            key = (j, self.block(p, j))
            if key not in self.known:
                self.known[key] = [i for f in self.flips for i in self.tables[j].get(key[1] ^ f, ())]
            found.update(self.known[key])
        return {i for i in found if (self.prints[i] ^ p).bit_count() <= self.radius}


class Items:
    """What a task needs of the items: shingles with their places, weights, fingerprints."""

    def __init__(self, rows: list[tuple[int, str]], k: int, radius: int):
        data, off = text_bytes(pa.array([t for _, t in rows], pa.string()))
        w = K.words(data, off, K.LETTERS)
        self.k, self.ids, self.weights, self.sizes = k, [], [], []
        places: dict[int, dict[int, list[tuple[int, int]]]] = {}
        for i, (name, _) in enumerate(rows):
            h = w.hash[w.first[i] : w.first[i + 1]]
            if not len(h):
                continue
            at = len(self.ids)
            self.ids.append(name)
            self.sizes.append(len(h))
            self.weights.append(shingle_weights(h, k))
            short = min(k, len(h))
            run = K.windows(K.Words(h, h, h, np.array([0, len(h)]), h), short)[0]
            for place, value in enumerate(run.tolist()):
                places.setdefault(short, {}).setdefault(value, []).append((at, place))
        self.lookup = {}
        for short, held in places.items():
            keys = np.array(sorted(held), dtype=np.uint64)
            bitmap = np.zeros(1 << 20, dtype=bool)
            bitmap[(keys >> U64(44)).astype(np.int64)] = True
            self.lookup[short] = (bitmap, keys, [held[x] for x in keys.tolist()])
        self.prints = [simhash(*x) for x in self.weights]
        self.index = MultiIndex(self.prints, radius)

    def starts(self, w: K.Words):
        """(text, first word, words) of each window that a shingle of an item lays, once."""
        seen: set[tuple[int, int, int]] = set()
        for short, (bitmap, keys, places) in self.lookup.items():
            h, at = K.windows(w, short)
            maybe = np.flatnonzero(bitmap[(h >> U64(44)).astype(np.int64)])
            where = np.minimum(np.searchsorted(keys, h[maybe]), len(keys) - 1)
            real = keys[where] == h[maybe]
            word = at[maybe[real]]
            text = np.searchsorted(w.first, word, side="right") - 1
            for p, t, x in zip(word.tolist(), text.tolist(), where[real].tolist(), strict=True):
                lo, hi = int(w.first[t]), int(w.first[t + 1])
                for item, place in places[x]:
                    seen.add((t, max(lo, min(p - place, hi - self.sizes[item])), self.sizes[item]))
        return sorted(seen)

    def matches(self, w: K.Words, least: float):
        """(text, item, first word in the text, words, distance, similarity): the best window of each text and item."""
        best: dict[tuple[int, int], tuple] = {}
        for t, start, size in self.starts(w):
            end = min(start + size, int(w.first[t + 1]))
            own = shingle_weights(w.hash[start:end], self.k)
            mark = simhash(*own)
            for item in self.index.near(mark):
                if self.sizes[item] != size:
                    continue
                similarity = weighted_similarity(own, self.weights[item])
                if similarity >= least and similarity > best.get((t, item), (0.0,))[0]:
                    best[t, item] = (similarity, start - int(w.first[t]), end - start, (mark ^ self.prints[item]).bit_count())
        for (t, item), (similarity, start, n, far) in sorted(best.items()):
            yield t, self.ids[item], start, n, far, similarity


def contaminated(docs: DataFrame, items: DataFrame, similarity: float = 0.8, k: int = 5, radius: int = 24, block_items: int = 20_000, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text: str = "text") -> DataFrame:
    """One row per document and benchmark item found in it: id, item_id, start_word, n_words, hamming, similarity.

    Words are runs of letters and digits (ASCII signs and blanks part them), A-Z in lower
    case. A document of fewer words than an item is one window. Items go out in blocks of
    `block_items`, so what a task holds is bounded; all documents meet every block. Null and
    empty texts and items match nothing; a repeated item or document gives rows of its own;
    the earliest of equally similar windows counts; empty tables give no rows. Other columns
    are ignored.
    """
    named = docs.select(F.col(id_col).cast("bigint").alias(id_col), F.col(text_col).cast("string").alias("text"))
    held = items.select(F.col(item_col).cast("bigint"), F.col(item_text).cast("string")).where(F.col(item_text).isNotNull())

    def runner(rows: list[tuple[int, str]]):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            known = Items(rows, k, radius)
            for batch in batches:
                data, off = text_bytes(batch.column(1))
                for lo, hi in slices(off):
                    found = list(known.matches(K.words(data, off[lo : hi + 1], K.LETTERS), similarity))
                    if found:
                        t, item, start, n, far, same = zip(*found, strict=True)
                        ids = batch.column(0).take(pa.array([lo + i for i in t]))
                        yield pa.RecordBatch.from_arrays([ids, pa.array(item, pa.int64()), pa.array(start, pa.int64()), pa.array(n, pa.int64()), pa.array(far, pa.int64()), pa.array(same, pa.float64())], [id_col, "item_id", "start_word", "n_words", "hamming", "similarity"])

        return run

    out, block = None, []
    for row in held.toLocalIterator():
        block.append(tuple(row))
        if len(block) == block_items:
            part = named.mapInArrow(tidied(runner(block)), f"{id_col} {FOUND}")
            out, block = part if out is None else out.union(part), []
    if block or out is None:
        part = named.mapInArrow(tidied(runner(block)), f"{id_col} {FOUND}")
        out = part if out is None else out.union(part)
    return out
