"""Token-id files: texts encoded in ascending id order into shards, each one wavelet matrix.

Texts are range-partitioned by id, so each task writes a run of ids. A shard is a row of a
Parquet data set (Spark's writer commits it whole or not at all, on any file system): its
place in the order, its document ids, their token counts, and the compressed matrix.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from . import kernels as K
from .pretokens import Splitter
from .shared import slices, small_batches, text_bytes, tidied
from .wavelet import WaveletMatrix, build

SHARD = "part int, seq int, doc_ids array<bigint>, counts array<bigint>, n_tokens bigint, matrix binary"


class Encoder:
    """Ids of texts by the tokenizer library, which sees each different pre-token once while it is kept."""

    def __init__(self, path: str, keep: int = 500_000):
        self.splitter = Splitter(path)
        self.keep = keep
        self.size = 1 << (2 * keep - 1).bit_length()
        self.levels = max(1, (self.splitter.library.get_vocab_size(with_added_tokens=True) - 1).bit_length())
        self.clear()

    def clear(self) -> None:
        self.keys = np.zeros(self.size, dtype=np.uint64)
        self.index = np.full(self.size, -1, dtype=np.int32)
        self.start = np.zeros(self.keep + 1, dtype=np.int64)
        self.held = 0
        self.ids = np.zeros(1 << 20, dtype=np.uint32)

    def find(self, h: np.ndarray) -> np.ndarray:
        """Index of each hash among those kept, or -1."""
        mask = np.uint64(self.size - 1)
        slot = (h & mask).astype(np.int64)
        out = self.index[slot]
        off = np.flatnonzero((out >= 0) & (self.keys[slot] != h))
        while len(off):
            slot[off] = slot[off] + 1 & self.size - 1
            out[off] = self.index[slot[off]]
            off = off[(out[off] >= 0) & (self.keys[slot[off]] != h[off])]
        return out

    def add(self, h: np.ndarray, texts: list[str]) -> None:
        found = [x.ids for x in self.splitter.library.encode_batch_fast(texts, add_special_tokens=False)]
        lens = np.fromiter(map(len, found), np.int64, len(found))
        flat = np.fromiter((i for x in found for i in x), np.uint32, int(lens.sum()))
        a = int(self.start[self.held])
        if a + len(flat) > len(self.ids):
            self.ids = np.concatenate((self.ids, np.zeros(max(len(self.ids), len(flat)), np.uint32)))
        self.ids[a : a + len(flat)] = flat
        n = self.held + np.arange(len(h), dtype=np.int32)
        self.start[n + 1] = a + np.cumsum(lens)
        self.held += len(h)
        slot = (h & np.uint64(self.size - 1)).astype(np.int64)
        todo = np.arange(len(h))
        while len(todo):  # one of those that want a free slot gets it; the others try the next
            free = todo[self.index[slot[todo]] < 0]
            self.index[slot[free]] = n[free]
            got = free[self.index[slot[free]] == n[free]]
            self.keys[slot[got]] = h[got]
            todo = np.setdiff1d(todo, got, assume_unique=True)
            slot[todo] = slot[todo] + 1 & self.size - 1

    def pieces(self, d: np.ndarray, h: np.ndarray, begin: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(ids, number of ids of each) of at most `keep` pre-tokens; those kept so far go when the fresh ones do not fit."""
        at = self.find(h)
        new = np.flatnonzero(at < 0)
        if len(new):
            fresh, where = np.unique(h[new], return_index=True)
            if self.held + len(fresh) > self.keep:
                self.clear()
                fresh, where = np.unique(h, return_index=True)
                new = np.arange(len(h))
            base = int(begin[0])
            raw = d[base : int(end[-1])].tobytes()
            for k in range(0, len(fresh), 100_000):
                spans = new[where[k : k + 100_000]]
                self.add(fresh[k : k + 100_000], [raw[s:e].decode("utf-8") for s, e in zip((begin[spans] - base).tolist(), (end[spans] - base).tolist(), strict=True)])
            at = self.find(h)
        a = self.start[at]
        n = self.start[at + 1] - a
        total = np.concatenate(([0], np.cumsum(n)))
        take = np.arange(total[-1]) + np.repeat(a - total[:-1], n)
        return self.ids[take], n

    def encode(self, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all texts, number of ids of each), of any number of different pre-tokens."""
        d, begin, first, special = self.splitter.split(data, offsets)
        if not len(d):
            return np.zeros(0, np.uint32), np.zeros(len(offsets) - 1, np.int64)
        end = np.append(begin[1:], len(d))
        h = K.span_hash(d, begin, end)
        cuts = [slice(k, k + self.keep) for k in range(0, len(h), self.keep)]
        found = [self.pieces(d, h[c], begin[c], end[c]) for c in cuts]
        total = np.concatenate(([0], np.cumsum(np.concatenate([n for _, n in found]))))
        return np.concatenate([ids for ids, _ in found]), np.diff(total[first])


_encoders: dict[str, Encoder] = {}


def encoder(path: str) -> Encoder:
    if path not in _encoders:
        _encoders[path] = Encoder(path)
    return _encoders[path]


def _writer(tokenizer: str, end_id: int, shard_tokens: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        work = encoder(tokenizer)
        part, seq = TaskContext.get().partitionId(), 0
        held: list[np.ndarray] = []
        docs: list = []
        counts: list[int] = []

        def flush() -> pa.RecordBatch:
            ids = np.concatenate(held)
            row = [[part], [seq], [docs], [counts], [len(ids)], [build(ids, work.levels)]]
            kinds = [pa.int32(), pa.int32(), pa.list_(pa.int64()), pa.list_(pa.int64()), pa.int64(), pa.binary()]
            return pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(row, kinds, strict=True)], ["part", "seq", "doc_ids", "counts", "n_tokens", "matrix"])

        size = 0
        for batch in batches:
            data, off = text_bytes(batch.column(1))
            names = batch.column(0).to_pylist()
            for lo, hi in slices(off, 2 << 20):
                ids, n = work.encode(data, off[lo : hi + 1])
                whole = np.insert(ids, np.cumsum(n), end_id)
                held.append(whole.astype(np.uint32))
                docs += names[lo:hi]
                counts += (n + 1).tolist()
                size += len(whole)
                if size >= shard_tokens:
                    yield flush()
                    held, docs, counts, size, seq = [], [], [], 0, seq + 1
        if docs:
            yield flush()

    return run


def write_token_files(docs: DataFrame, path: str, tokenizer: str, end_id: int = 0, shard_tokens: int = 2_000_000, id_col: str = "doc_id", text_col: str = "text") -> None:
    """Encodes every text, appends `end_id`, and writes the ids in ascending id order to `path`.

    Null texts are empty (the end id alone); null ids come first; repeated ids are written
    one after the other, in the order of their texts. An empty table writes no shard. No
    text is cut; a text's ids never leave its shard. Other columns are ignored.
    """
    named = docs.select(F.col(id_col).cast("bigint").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    n = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    ordered = named.repartitionByRange(n, "doc_id").sortWithinPartitions("doc_id", "text")
    with small_batches(docs.sparkSession):
        ordered.mapInArrow(tidied(_writer(tokenizer, end_id, shard_tokens)), SHARD).write.option("compression", "none").parquet(path)


def read_token_files(spark: SparkSession, path: str) -> DataFrame:
    """One row per document, from the files: doc_id, start (ids of all documents before it), n_tokens, ids_crc32."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part, seq, docs, counts, blob in zip(*(batch.column(c) for c in range(5)), strict=True):
                ids = WaveletMatrix(blob.as_py()).all().astype("<u4")
                n = np.array(counts.values)
                end = np.cumsum(n)
                crc = [zlib.crc32(ids[e - k : e]) for k, e in zip(n.tolist(), end.tolist(), strict=True)]
                m = len(n)
                yield pa.RecordBatch.from_arrays([pa.array([part.as_py()] * m, pa.int32()), pa.array([seq.as_py()] * m, pa.int32()), docs.values, pa.array(end - n), pa.array(n), pa.array(crc, pa.int64())], ["part", "seq", "doc_id", "within", "n_tokens", "ids_crc32"])

    shards = spark.read.schema(SHARD).parquet(path)
    order = Window.orderBy("part", "seq").rowsBetween(Window.unboundedPreceding, -1)
    before = shards.select("part", "seq", "n_tokens").withColumn("before", F.coalesce(F.sum("n_tokens").over(order), F.lit(0))).drop("n_tokens")
    rows = shards.select("part", "seq", "doc_ids", "counts", "matrix").mapInArrow(tidied(run), "part int, seq int, doc_id bigint, within bigint, n_tokens bigint, ids_crc32 bigint")
    return rows.join(before, ["part", "seq"]).select("doc_id", (F.col("before") + F.col("within")).alias("start"), "n_tokens", "ids_crc32")


def token_sequences(spark: SparkSession, path: str) -> DataFrame:
    """One row per document with its ids, without the end id: doc_id, ids array<bigint>."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for docs, counts, blob in zip(*(batch.column(c) for c in range(3)), strict=True):
                ids = WaveletMatrix(blob.as_py()).all().astype(np.int64)
                n = np.array(counts.values)
                keep = np.ones(len(ids), dtype=bool)
                keep[np.cumsum(n) - 1] = False
                at = np.concatenate(([0], np.cumsum(n - 1)))
                yield pa.RecordBatch.from_arrays([docs.values, pa.LargeListArray.from_arrays(at, ids[keep]).cast(pa.list_(pa.int64()))], ["doc_id", "ids"])

    return spark.read.schema(SHARD).parquet(path).select("doc_ids", "counts", "matrix").mapInArrow(run, "doc_id bigint, ids array<bigint>")
