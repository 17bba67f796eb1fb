"""Token counts of texts by the compiled transducer of a byte-level BPE tokenizer file."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import slices, text_bytes
from .transducer import Transducer

_compiled: dict[str, Transducer] = {}


def transducer(path: str) -> Transducer:
    """One transducer per Python worker: its transitions serve all tasks that the worker runs."""
    if path not in _compiled:
        _compiled[path] = Transducer(path)
    return _compiled[path]


def count_tokens(docs: DataFrame, tokenizer: str, limit: int = 1024, chunk: int = 256, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per document: id, n_bytes (UTF-8), n_tokens, over_limit (n_tokens > limit).

    `tokenizer` is the path of a byte-level BPE file on every executor. Nothing is truncated
    or added; special strings inside a text count as the library takes them. A null text is
    empty: 0 bytes, 0 tokens. Texts may be of any length; repeated rows and null ids are
    kept; an empty table gives no rows; other columns are ignored.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        machine = transducer(tokenizer)
        for batch in batches:
            data, off = text_bytes(batch.column(1))
            counts = [machine.counts(data, off[lo : hi + 1], chunk) for lo, hi in slices(off)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(np.diff(off), pa.int64()), pa.array(np.concatenate(counts or [np.zeros(0)]), pa.int64())], [id_col, "n_bytes", "n_tokens"])

    named = docs.select(F.col(id_col).cast("bigint").alias(id_col), F.col(text_col).cast("string").alias("text"))
    return named.mapInArrow(run, f"{id_col} bigint, n_bytes bigint, n_tokens bigint").withColumn("over_limit", F.col("n_tokens") > limit)
