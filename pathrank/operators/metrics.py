"""Cost measures of runs: rates, speedups, draws, branches, balance and message volume."""

from __future__ import annotations

import time
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions.draws import draw


@dataclass
class Run:
    """A timed sampling; building the graph is left out. `estimated`: scaled up from fewer paths."""

    engine: str
    graph: str
    samples: int
    seconds: float
    estimated: bool = False

    @property
    def rate(self) -> float:
        return self.samples / self.seconds if self.seconds else 0.0


def timed(engine: str, graph: str, samples: int, make) -> Run:
    """Runs make() into a sink that keeps nothing."""
    start = time.perf_counter()
    make().write.format("noop").mode("overwrite").save()
    return Run(engine, graph, samples, time.perf_counter() - start)


def extrapolated(run: Run, samples: int) -> Run:
    """The time for `samples` paths at the pace of a smaller run."""
    return Run(run.engine, run.graph, samples, run.seconds * samples / max(1, run.samples), True)


def speedup(base: Run, other: Run) -> float:
    """Time of the base over time of the other, for as many paths."""
    return (base.seconds / base.samples) / (other.seconds / other.samples)


def strong_efficiency(one: Run, many: Run, workers: int) -> float:
    return one.seconds / (workers * many.seconds)


def weak_efficiency(one: Run, many: Run, workers: int) -> float:
    return many.rate / (workers * one.rate)


def branches(trace: DataFrame) -> DataFrame:
    """(branch, steps, share) of the steps that were tried."""
    tried = trace.where("branch <> 'seed'")
    counts = tried.groupBy("branch").agg(F.count("*").alias("steps"))  # a row per branch
    return counts.withColumn("share", F.col("steps") / F.sum("steps").over(Window.partitionBy()))


def observed_draws(trace: DataFrame) -> DataFrame:
    """(branch, accepted, draws, mean_draws) of the branches that draw again."""
    tried = trace.where("branch in ('hub', 'reject')")
    return tried.groupBy("branch").agg(F.sum(F.col("accepted").cast("bigint")).alias("accepted"), F.sum("used").alias("draws")).withColumn("mean_draws", F.col("draws") / F.col("accepted"))


def lengths(walks: DataFrame) -> DataFrame:
    """(len, size, walks, early): asked and reached lengths, and how many ended without a way on."""
    return walks.groupBy("len", F.size("path").alias("size")).agg(F.count("*").alias("walks"), F.sum(F.col("ended_early").cast("bigint")).alias("early"))


def volume(trace: DataFrame) -> DataFrame:
    """(step, messages, bytes): walks that travel at each superstep and the path bytes that they carry."""
    return trace.where("not done").groupBy("step").agg(F.count("*").alias("messages"), F.sum(8 * F.col("size")).cast("bigint").alias("bytes"))


def balance(counts: DataFrame, column: str, places: int) -> DataFrame:
    """One row: largest and mean count over `places` places (absent ones hold 0), and their ratio."""
    row = counts.agg(F.max(column).alias("largest"), (F.sum(column) / places).alias("mean"))
    return row.withColumn("ratio", F.col("largest") / F.col("mean"))


def arrivals(trace: DataFrame, places: int, backend: str = "xxhash64") -> DataFrame:
    """(place, arrivals): steps worked on by the owner of each (vertex, shard), owners being hash places."""
    tried = trace.where("branch <> 'seed'")
    return tried.groupBy(F.pmod(draw(backend, 0, F.col("at"), F.lit("P") if backend == "md5" else F.lit(0), F.col("shard")), F.lit(places)).alias("place")).agg(F.count("*").alias("arrivals"))


def walked_draws(walks: DataFrame, lists: DataFrame) -> DataFrame:
    """Per step of complete walks, the expected draws with the visited neighbours and their worst case (null where unbounded)."""
    steps = walks.select("path", F.posexplode(F.slice("path", F.lit(1), F.greatest(F.size("path") - 1, F.lit(0)))).alias("i", "v"))
    met = steps.join(lists, "v").withColumn("so_far", F.slice("path", F.lit(1), F.col("i") + 1))
    d, seen = F.size("nb"), F.size(F.array_intersect("nb", "so_far"))
    return met.select((d / (d - seen)).alias("expected"), F.when(d > F.size("so_far"), d / (d - F.size("so_far"))).alias("worst"))
