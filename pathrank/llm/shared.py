"""What several operators of this subpackage need: tables, staged results, Arrow access."""

from __future__ import annotations

import ctypes
import uuid
from collections.abc import Callable, Iterator
from contextlib import contextmanager

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Observation, SparkSession

LOCAL_DIR = "/tmp/checkpoints"
#: Rows up to which a DataFrame of a few numbers per row may be broadcast.
BROADCAST_ROWS = 4_000_000


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share: `spark.checkpoint.dir`. Only a session on one machine does without."""
    held = spark.sparkContext._jsc.sc().getCheckpointDir()
    if held.isDefined():
        return held.get()
    path = spark.conf.get("spark.checkpoint.dir", None)
    if not path and spark.sparkContext.master.split("[")[0] != "local":
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    spark.sparkContext.setCheckpointDir(path or LOCAL_DIR)
    return spark.sparkContext._jsc.sc().getCheckpointDir().get()


#: Rows and bytes that go to Python at a time while a result is staged: a batch then takes a few megabytes, long texts or not.
SMALL_BATCHES = {"spark.sql.execution.arrow.maxRecordsPerBatch": 1000, "spark.sql.execution.arrow.maxBytesPerBatch": 8 << 20}


@contextmanager
def small_batches(spark: SparkSession):
    """Runs what is planned inside with batches of at most SMALL_BATCHES, and puts the session's own limits back. A text beyond the bytes is a batch by itself."""
    own = {key: spark.conf.get(key) for key in SMALL_BATCHES}
    for key, most in SMALL_BATCHES.items():
        held = own[key].removesuffix("b")
        if not held.isdecimal() or not 0 < int(held) <= most:  # a limit with another unit is replaced as well
            spark.conf.set(key, str(most))
    try:
        yield
    finally:
        for key, value in own.items():
            spark.conf.set(key, value)


def staged(df: DataFrame, name: str) -> DataFrame:
    """`df` written as Parquet to the shared folder and read again: lineage ends here."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    with small_batches(spark):
        df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def observed(df: DataFrame, **measures: Column) -> tuple[DataFrame, Observation]:
    """`df`, and aggregates of its rows that are taken while it is staged: a job of its own for each costs the driver memory."""
    seen = Observation()
    return df.observe(seen, *[measure.alias(key) for key, measure in measures.items()]), seen


def staged_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"


def tidied(run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]):
    """`run`, which gives the memory that it no longer needs back when a task ends: workers outlive their tasks."""

    def whole(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from run(batches)
        pa.default_memory_pool().release_unused()
        if trim := getattr(ctypes.CDLL(None), "malloc_trim", None):  # glibc alone has it
            trim(0)

    return whole


def text_bytes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """UTF-8 bytes and int64 offsets of a string column; a null counts as the empty text."""
    if column.null_count:
        column = column.fill_null("")
    if not pa.types.is_large_string(column.type):
        column = column.cast(pa.large_string())
    _, offsets, data = column.buffers()
    off = np.frombuffer(offsets, dtype=np.int64)[column.offset : column.offset + len(column) + 1] if len(column) else np.zeros(1, np.int64)
    return (np.frombuffer(data, dtype=np.uint8) if data is not None else np.zeros(0, np.uint8)), off


def slices(offsets: np.ndarray, limit: int = 4 << 20):
    """Row ranges (lo, hi) of at most `limit` bytes each, one row at least."""
    lo, n = 0, len(offsets) - 1
    while lo < n:
        hi = max(lo + 1, int(np.searchsorted(offsets, offsets[lo] + limit, side="right")) - 1)
        yield lo, min(hi, n)
        lo = min(hi, n)
