"""Edges that arrive as events: windowed degrees, sessions, consecutive users, and refresh of a stored graph."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..plans.staging import shared_dir

EVENTS = "event_id bigint, ts timestamp, user_id bigint, event_type string, value double, props string"


def events(spark: SparkSession, sf_dir: str, schema: T.StructType | None = None) -> DataFrame:
    """The events table as a stream of its files."""
    path = f"{sf_dir}/events.parquet"
    rows = spark.readStream.schema(schema or spark.read.parquet(path).schema).parquet(path[:-1] + "[t]")
    return rows.withColumn("ts", F.col("ts").cast("timestamp"))


def edges(stream: DataFrame, late: str = "1 hour") -> DataFrame:
    """(ts, user_id, event_type): each edge once per watermark; later copies and late rows are dropped."""
    return stream.select("ts", "user_id", "event_type").withWatermark("ts", late).dropDuplicatesWithinWatermark(["user_id", "event_type"])


def tumbling(stream: DataFrame, width: str = "1 day", late: str = "1 hour") -> DataFrame:
    """(start, event_type, events): arrivals at each type per window."""
    counts = stream.withWatermark("ts", late).groupBy(F.window("ts", width), "event_type").agg(F.count("*").alias("events"))
    return counts.select(F.col("window.start").alias("start"), "event_type", "events")


def sessions(stream: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    """(user_id, start, end, events): runs of a user's events with no gap between them."""
    counts = stream.withWatermark("ts", late).groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("events"))
    return counts.select("user_id", F.col("session_window.start").alias("start"), F.col("session_window.end").alias("end"), "events")


def consecutive(stream: DataFrame) -> DataFrame:
    """(event_type, day, a, b): users of events that follow each other within a type and day; the last user is state."""
    out = "event_type string, day string, a bigint, b bigint"

    def follow(key, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        rows = pd.concat(list(batches)).sort_values(["ts", "event_id"])
        users = rows["user_id"].tolist()
        if state.exists:
            users = [state.get[0], *users]
        state.update((int(users[-1]),))
        yield pd.DataFrame({"event_type": key[0], "day": key[1], "a": users[:-1], "b": users[1:]})

    keyed = stream.select("event_id", "ts", "user_id", "event_type", F.date_format("ts", "yyyy-MM-dd").alias("day"))
    return keyed.groupBy("event_type", "day").applyInPandasWithState(follow, out, "last bigint", "append", "NoTimeout")


def drained(result: DataFrame, mode: str) -> DataFrame:
    """Runs a streaming result over all there is and returns its rows as a table in the shared folder."""
    spark = result.sparkSession
    base = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"

    def write(batch: DataFrame, number: int) -> None:
        target = f"{base}/out" if mode == "complete" else f"{base}/out/batch={number}"
        batch.write.mode("overwrite").parquet(target)

    query = result.writeStream.outputMode(mode).option("checkpointLocation", f"{base}/state").trigger(availableNow=True).foreachBatch(write).start()
    query.awaitTermination()
    return spark.read.parquet(f"{base}/out").select(result.columns)


def touched(slots: DataFrame, arrivals: DataFrame) -> DataFrame:
    """Vertices whose slots a batch of new edges (src, dst) changes."""
    ends = arrivals.select(F.col("src").alias("v")).union(arrivals.select("dst")).distinct()
    return slots.select("v").distinct().join(ends, "v", "right").select("v")


def merged(edges_: DataFrame, arrivals: DataFrame) -> DataFrame:
    """Canonical edges with those of a batch, once each."""
    new = arrivals.where("src <> dst").select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst"))
    return edges_.select("src", "dst").union(new).distinct()
