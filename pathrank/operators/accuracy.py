"""How good an estimate is, against exact values or another ranking."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..plans.planner import error_bound


def errors(estimate: DataFrame, exact: DataFrame, n: int, alpha: float = 0.2) -> DataFrame:
    """One row: largest and mean absolute error, the bound, and the share of vertices within it. Missing values are 0."""
    bound, _ = error_bound(n, alpha)
    both = estimate.select("v", "estimate").join(exact.select("v", "centrality"), "v", "outer")
    off = F.abs(F.coalesce("estimate", F.lit(0.0)) - F.coalesce("centrality", F.lit(0.0)))
    return both.select(off.alias("off")).agg(F.max("off").alias("max_error"), F.avg("off").alias("mean_error"), F.lit(bound).alias("bound"), F.avg((F.col("off") <= bound).cast("int")).alias("within"))


def topk_overlap(a: DataFrame, by_a: str, b: DataFrame, by_b: str, k: int) -> DataFrame:
    """One row: how many of the first k vertices of one ranking are among the first k of the other, and the share."""
    first = a.orderBy(F.desc(by_a), "v").limit(k).select("v")
    other = b.orderBy(F.desc(by_b), "v").limit(k).select("v")
    return first.join(other, "v", "left_semi").agg(F.count("*").alias("shared")).select(F.lit(k).cast("bigint").alias("k"), "shared", (F.col("shared") / k).alias("overlap"))


def _ranks(df: DataFrame, by: str, out: str) -> DataFrame:
    """Mean ranks of equal values, from the counts of the distinct ones."""
    sizes = df.groupBy(F.col(by).alias("value")).agg(F.count("*").alias("n"))
    upto = F.sum("n").over(Window.orderBy("value"))
    return df.select("v", F.col(by).alias("value")).join(sizes.withColumn("rank", upto - (F.col("n") - 1) / 2), "value").select("v", F.col("rank").alias(out))


def rank_correlation(a: DataFrame, by_a: str, b: DataFrame, by_b: str) -> DataFrame:
    """One row: Spearman's correlation of two rankings of the same vertices."""
    return _ranks(a, by_a, "x").join(_ranks(b, by_b, "y"), "v").agg(F.corr("x", "y").alias("spearman"))
