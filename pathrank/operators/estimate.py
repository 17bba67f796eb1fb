"""From tallies to centrality: scales, the edge variant, rankings, and the whole estimator."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.paths import path_edges
from ..plans import planner
from .placement import SplitGraph
from .sampler import sample

SCALES = ("count", "probability", "length_sum")


def scaled(visits: DataFrame, n: int, samples: int, kappa: int, scale: str = "probability") -> DataFrame:
    """visits with `estimate`: the count, count n / T, or kappa n count / T."""
    if scale not in SCALES:
        raise ValueError(f"scale is one of {SCALES}")
    factor = {"count": 1.0, "probability": n / max(1, samples), "length_sum": kappa * n / max(1, samples)}[scale]
    return visits.withColumn("estimate", F.col("visits") * factor)


def with_zeros(visits: DataFrame, n: int) -> DataFrame:
    """Every vertex 0..n-1, unvisited ones with 0."""
    every = visits.sparkSession.range(n).select(F.col("id").alias("v"))
    return every.join(visits, "v", "left").select("v", F.coalesce("visits", F.lit(0)).cast("bigint").alias("visits"))


def kpath(graph: SplitGraph, kappa: int | None = None, samples: int | None = None, alpha: float = 0.2, scale: str = "probability", count_source: bool = True, length_unit: str = "vertices", edge_count: str = "undirected", **more) -> DataFrame:
    """(v, visits, estimate) of every vertex; kappa and samples follow from the graph and alpha unless given.

    length_unit 'edges': lengths count edges, 1..kappa of them, so paths have one vertex more.
    engine 'auto': the one that the planner picks for the graph's size and largest degree. count_source
    False: a path doesn't count for the vertex that it starts from.
    """
    if more.get("engine") == "auto":
        more["engine"] = chosen_engine(graph)
    if length_unit not in ("vertices", "edges"):
        raise ValueError("length_unit is 'vertices' or 'edges'")
    planner.checked_alpha(alpha)
    kappa = kappa or planner.kappa(graph.n, graph.m, edge_count)
    samples = planner.samples(graph.n, kappa, alpha) if samples is None else samples
    if length_unit == "edges" or not count_source:
        paths = sample(graph, kappa, samples, emit="paths", length="edges" if length_unit == "edges" else "uniform", **more)
        cells = F.col("path") if count_source else F.slice("path", F.lit(2), F.greatest(F.size("path") - 1, F.lit(0)))
        visits = paths.select(F.explode(cells).alias("v")).groupBy("v").agg(F.count("*").alias("visits"))
    else:
        visits = sample(graph, kappa, samples, emit="counts", **more)
    return scaled(with_zeros(visits, graph.n), graph.n, samples, kappa, scale)


def chosen_engine(graph: SplitGraph) -> str:
    """The planner's engine for a graph: by its bytes and its largest degree."""
    largest = graph.degrees.agg(F.max("d")).first()[0] or 0
    return planner.engine(graph.n, graph.m, largest, planner.BROADCAST_BYTES)


def kpath_edges(graph: SplitGraph, kappa: int, samples: int, **more) -> DataFrame:
    """(src, dst, visits): how often paths run along each edge."""
    paths = sample(graph, kappa, samples, emit="paths", **more)
    along = paths.select(F.explode(path_edges(F.col("path"))).alias("e"))
    return along.groupBy("e.src", "e.dst").agg(F.count("*").alias("visits")).select("src", "dst", "visits")


def from_paths(paths: DataFrame) -> DataFrame:
    """(v, visits) counted when paths are complete."""
    return paths.select(F.explode("path").alias("v")).groupBy("v").agg(F.count("*").alias("visits"))


def top(estimates: DataFrame, k: int, by: str = "estimate") -> DataFrame:
    """The k vertices of the highest value, smaller ids first among equals."""
    return estimates.orderBy(F.desc(by), "v").limit(k)
