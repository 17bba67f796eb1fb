"""Connected components by alternating star contraction, as staged DataFrame joins."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import observed, staged


def _kept(edges: DataFrame, name: str) -> tuple[DataFrame, dict[str, object]]:
    """The staged edges, with their number and a sum that tell whether a round has changed them."""
    edges, seen = observed(edges, rows=F.count("*"), sum=F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")).cast("string"))
    return staged(edges, name), seen.get


def components(links: DataFrame, name: str = "components", rounds: int = 60) -> DataFrame:
    """(node, component): the smallest node reachable, for every node in `links` (a, b: BIGINT).

    Each round hangs the larger neighbours, then the smaller ones, on the smallest node
    known; the number of rounds grows with the logarithm of the diameter. The smallest
    neighbour is found by a partial aggregate, so a node with many links is no hot group.
    Null ends and loops are ignored; no links give no rows.
    """
    edges, seen = _kept(links.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct(), name)
    for _ in range(rounds):  # u is always the larger end
        both = edges.union(edges.select("v", "u"))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        large = edges.join(least.withColumnRenamed("u", "v"), "v").select("u", F.col("m").alias("v")).distinct()
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").select(F.expr("if(v = m, u, v)").alias("u"), F.col("m").alias("v")).distinct()
        edges, now = _kept(small, name)
        if now == seen:
            break
        seen = now
    else:
        raise RuntimeError("components did not settle")
    return edges.select(F.col("u").alias("node"), F.col("v").alias("component")).union(edges.select(F.col("v"), F.col("v")).distinct())
