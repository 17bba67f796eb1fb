"""Stupid-backoff scores of documents from n-gram counts of the same corpus.

Documents are dealt into blocks by hash. Each block lists its distinct n-grams (56-bit
hashes) with their counts, cut by hash into buckets; a bucket adds up the lists of all
blocks, which is its part of the count table, and answers each list with the corpus
counts. The answers are joined to the block's n-grams again and summed per document. Lists
travel packed: sorted, as differences, byte planes compressed.
"""

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernels as K
from .shared import slices, text_bytes

U64 = np.uint64
#: Bits of an n-gram's hash. Among 10**12 n-grams one in 70,000 shares its hash with another.
BITS = 56


def pack(x: np.ndarray) -> bytes:
    """Unsigned integers as compressed byte planes."""
    planes = np.ascontiguousarray(x.astype("<u8").view(np.uint8).reshape(-1, 8).T)
    return zstandard.ZstdCompressor(level=1).compress(planes.tobytes())


def unpack(blob: bytes) -> np.ndarray:
    planes = np.frombuffer(zstandard.ZstdDecompressor().decompress(blob), np.uint8).reshape(8, -1)
    return np.ascontiguousarray(planes.T).view("<u8").reshape(-1)


def pack_sorted(x: np.ndarray) -> bytes:
    return pack(np.diff(x, prepend=U64(0)))


def unpack_sorted(blob: bytes) -> np.ndarray:
    return np.cumsum(unpack(blob), dtype=np.uint64)


def block_words(texts: pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """(word hashes, index of the first word of each text) of one block."""
    hashes, counts = [np.zeros(0, np.uint64)], [np.zeros(0, np.int64)]
    for chunk in texts.chunks:
        data, off = text_bytes(chunk)
        for lo, hi in slices(off):
            w = K.words(data, off[lo : hi + 1], K.LOWER)
            hashes.append(w.hash)
            counts.append(w.counts)
    return np.concatenate(hashes), np.concatenate(([0], np.cumsum(np.concatenate(counts)))).astype(np.int64)


def ngrams(h: np.ndarray, first: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Upper BITS bits of the hash of each n-gram, and the index of its first word."""
    x, at = K.windows(K.Words(h, h, h, first, h), k)
    return x >> U64(64 - BITS), at


def _request(order: int, buckets: int):
    width = (1 << BITS) // buckets

    def run(key: tuple[pa.Scalar, ...], table: pa.Table) -> pa.Table:
        h, first = block_words(table.column("text"))
        rows = []
        for k in range(1, order + 1):
            keys, counts = np.unique(ngrams(h, first, k)[0], return_counts=True)
            cuts = np.searchsorted(keys, np.arange(1, buckets, dtype=np.uint64) * U64(width))
            for b, (x, n) in enumerate(zip(np.split(keys, cuts), np.split(counts, cuts), strict=True)):
                if len(x):
                    rows.append((b, k, key[0].as_py(), pack_sorted(x), pack(n)))
        names, kinds = ("bucket", "k", "block", "keys", "counts"), (pa.int32(), pa.int32(), pa.int32(), pa.binary(), pa.binary())
        return pa.table({n: pa.array([r[i] for r in rows], t) for i, (n, t) in enumerate(zip(names, kinds, strict=True))})

    return run


def _answer(key: tuple[pa.Scalar, ...], table: pa.Table) -> pa.Table:
    lists = [unpack_sorted(x.as_py()) for x in table.column("keys")]
    counts = [unpack(x.as_py()) for x in table.column("counts")]
    keys, where = np.unique(np.concatenate(lists), return_inverse=True)
    total = np.bincount(where, weights=np.concatenate(counts), minlength=len(keys)).astype(np.int64)
    answers = np.split(total[where], np.cumsum([len(x) for x in lists])[:-1])
    return table.select(["block", "k", "bucket"]).append_column("totals", pa.array([pack(a) for a in answers], pa.binary()))


def _score(order: int, alpha: float, least: int, total: int, id_col: str):
    def run(key: tuple[pa.Scalar, ...], docs: pa.Table, answers: pa.Table) -> pa.Table:
        h, first = block_words(docs.column("text"))
        held = sorted(zip(answers.column("k").to_pylist(), answers.column("bucket").to_pylist(), answers.column("totals").to_pylist(), strict=True))
        counts = []
        for k in range(1, order + 1):
            x, at = ngrams(h, first, k)
            found = np.zeros(len(h), dtype=np.int64)  # of the n-gram that starts at each word
            if len(x):
                known = np.concatenate([unpack(blob) for kk, _, blob in held if kk == k]).astype(np.int64)
                found[at] = known[np.unique(x, return_inverse=True)[1]]
            counts.append(found)
        score = np.zeros(len(h))
        open_ = np.ones(len(h), dtype=bool)
        for k in range(order, 1, -1):
            whole = np.zeros(len(h), dtype=np.int64)
            whole[k - 1 :] = counts[k - 1][: len(h) - k + 1] if len(h) >= k else 0
            before = np.zeros(len(h), dtype=np.int64)
            before[k - 1 :] = counts[k - 2][: len(h) - k + 1] if len(h) >= k else 0
            use = open_ & (whole >= least)
            score[use] += np.log(whole[use] / before[use])
            open_ &= ~use
            place = np.arange(len(h)) - np.repeat(first[:-1], np.diff(first))
            score[open_ & (place >= k - 1)] += np.log(alpha)
        score[open_] += np.log(counts[0][open_] / total)
        sums = np.concatenate(([0.0], np.cumsum(score)))
        n = np.diff(first)
        return pa.table({id_col: docs.column(id_col), "n_words": pa.array(n, pa.int64()), "log_score": pa.array(sums[first[1:]] - sums[first[:-1]], pa.float64())})

    return run


def _count_words(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    n = 0
    for batch in batches:
        data, off = text_bytes(batch.column(0))
        n += sum(len(K.words(data, off[lo : hi + 1], hashes=False).start) for lo, hi in slices(off))
    yield pa.RecordBatch.from_arrays([pa.array([n], pa.int64())], ["n"])


def score_documents(docs: DataFrame, order: int = 3, alpha: float = 0.4, least: int = 2, blocks: int | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per document: id, n_words, log_score, mean_log_score (null without words).

    A word's score is count(n-gram) / count(the n-gram without it) for the longest n-gram of
    up to `order` words that ends there and occurs `least` times or more in the corpus, times
    `alpha` for each longer one given up; at last count(word) / all words. Words are parted by
    blanks, A-Z in lower case; n-grams stay within a document and counts cover all of them.
    Null and empty texts: 0 words, log_score 0. Repeated rows are kept and counted; null ids
    are kept; an empty table gives no rows; other columns are ignored.
    """
    if order < 1 or not 0 < alpha <= 1:
        raise ValueError("order starts at 1 and alpha lies in (0, 1]")
    blocks = blocks or int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    named = docs.select(F.col(id_col).cast("bigint").alias(id_col), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"))
    total = named.select("text").mapInArrow(_count_words, "n bigint").agg(F.sum("n")).first()[0] or 0
    dealt = named.withColumn("block", F.pmod(F.xxhash64(id_col, "text"), blocks).cast("int")).repartition(blocks, "block")
    asked = dealt.groupBy("block").applyInArrow(_request(order, blocks), "bucket int, k int, block int, keys binary, counts binary")
    answered = asked.groupBy("bucket", "k").applyInArrow(_answer, "block int, k int, bucket int, totals binary")
    out = dealt.groupBy("block").cogroup(answered.groupBy("block")).applyInArrow(_score(order, alpha, least, total, id_col), f"{id_col} bigint, n_words bigint, log_score double")
    return out.withColumn("mean_log_score", F.when(F.col("n_words") > 0, F.col("log_score") / F.col("n_words")))
