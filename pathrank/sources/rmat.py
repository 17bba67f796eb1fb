"""Recursive-matrix graphs from nothing but a range of edge numbers."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.draws import draw

#: Public benchmark probabilities of the quadrants, in units of 1/100.
QUADRANTS = (57, 19, 19, 5)


def edges(spark: SparkSession, scale: int, edge_factor: int = 16, quadrants: tuple[int, int, int, int] = QUADRANTS, seed: int = 42, backend: str = "xxhash64") -> DataFrame:
    """Canonical edges (src < dst, once each) of an R-MAT graph on 2**scale vertices; one draw per edge and bit."""
    if sum(quadrants) != 100 or not 1 <= scale <= 40:
        raise ValueError("quadrants add up to 100 and the scale lies in 1..40")
    a, b, c, _ = quadrants
    src = dst = F.lit(0).cast("bigint")
    for bit in range(scale):
        u = F.pmod(draw(backend, seed, F.col("id"), F.lit(bit), 0), F.lit(100))
        src = src * 2 + F.when(u >= a + b, 1).otherwise(0)
        dst = dst * 2 + F.when((u >= a) & (u < a + b) | (u >= a + b + c), 1).otherwise(0)
    drawn = spark.range(edge_factor << scale).select(src.alias("x"), dst.alias("y"))
    return drawn.where("x <> y").select(F.least("x", "y").alias("src"), F.greatest("x", "y").alias("dst")).distinct()
