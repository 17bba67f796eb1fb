"""SQL surface: table functions over views, a walk that explains itself, and a measure of concentration."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import pandas_udf, udtf

from .draws import LENGTH, SOURCE, draws


@pandas_udf(T.DoubleType())
def gini(values: pd.Series) -> float:
    """How unevenly non-negative values are spread: 0 for equal ones, towards 1 if one has all."""
    x = np.sort(values.dropna().to_numpy(dtype=float))
    if not len(x) or not x.sum():
        return 0.0
    return float((2 * np.arange(1, len(x) + 1) - len(x) - 1) @ x / (len(x) * x.sum()))


@pandas_udf(T.BooleanType())
def simple_path(paths: pd.Series) -> pd.Series:
    """Whether no vertex comes twice; a check of the built-in form."""
    return paths.map(lambda p: p is not None and len(set(p)) == len(p))


@udtf(returnType=T.StructType([T.StructField("walk", T.LongType()), T.StructField("len", T.IntegerType()), T.StructField("source", T.LongType())]))
class WalkSeeds:
    """trace_seeds(first, last, kappa, n, seed): what walks of a range start with, by the md5 draws."""

    def eval(self, first: int, last: int, kappa: int, n: int, seed: int):
        walk = np.arange(first, last, dtype=np.int64)
        zero = np.zeros(len(walk), np.int64)
        length = 1 + draws("md5", seed, walk, LENGTH, zero) % kappa
        source = draws("md5", seed, walk, SOURCE, zero) % n
        for row in zip(walk.tolist(), length.tolist(), source.tolist(), strict=True):
            yield row


def trace_walk(spark: SparkSession, slots: DataFrame, path: list[int]) -> DataFrame:
    """One row per step of a path: vertex, neighbours, how many of them were visited before, and the next vertex."""
    rows = [(i, v, path[i + 1] if i + 1 < len(path) else None, path[: i + 1]) for i, v in enumerate(path)]
    steps = spark.createDataFrame(rows, "place int, v bigint, next bigint, so_far array<bigint>")
    met = slots.join(F.broadcast(steps), "v")
    return met.groupBy("place", "v", "next").agg(F.sum(F.size("nb")).alias("neighbours"), F.sum(F.size(F.array_intersect("nb", "so_far"))).alias("visited"))


def register(spark: SparkSession) -> None:
    """Makes gini, simple_path and trace_seeds known to SQL."""
    spark.udf.register("gini", gini)
    spark.udf.register("simple_path", simple_path)
    spark.udtf.register("trace_seeds", WalkSeeds)


def kpath_view(spark: SparkSession, edges_view: str, kappa: int, samples: int, name: str = "kpath_centrality", **more) -> DataFrame:
    """Centrality of a view with columns a and b (keys of the ends), left as a view (key, visits, estimate) for SQL."""
    from ..operators import estimate, graphs, sampler

    pairs = spark.table(edges_view).select(F.col("a").cast("string").alias("a"), F.col("b").cast("string").alias("b")).where("a <> b").distinct()
    g = graphs.of_pairs(pairs)
    engine = more.pop("engine", "split_hub")
    held = sampler.build(engine if engine not in ("broadcast", "block") else "split_hub", g.edges, g.n, m=g.m)
    found = estimate.kpath(held, kappa, samples, engine=engine, **more).join(g.vertices, "v").select("key", "visits", "estimate")
    found.createOrReplaceTempView(name)
    return found
