"""Column functions over lists and paths."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def locate(index: Column, shards, offset=0) -> tuple[Column, Column]:
    """(shard, place in the shard) of a list index dealt round robin from shard `offset` on."""
    shards = F.lit(shards) if isinstance(shards, int) else shards
    offset = F.lit(offset) if isinstance(offset, int) else offset
    return F.pmod(index + offset, shards).cast("int"), F.floor(index / shards).cast("bigint")


def expected_draws(degree: Column, visited: Column) -> Column:
    """Mean draws until an unvisited neighbour turns up; null where there is none."""
    return F.when(degree > visited, degree / (degree - visited))


def is_simple(path: Column) -> Column:
    return F.size(F.array_distinct(path)) == F.size(path)


def path_edges(path: Column) -> Column:
    """Edges along a path as structs (src, dst), src below dst."""
    pairs = F.zip_with(F.slice(path, F.lit(1), F.greatest(F.size(path) - 1, F.lit(0))), F.slice(path, F.lit(2), F.greatest(F.size(path) - 1, F.lit(0))), lambda a, b: F.struct(F.least(a, b).alias("src"), F.greatest(a, b).alias("dst")))
    return F.when(F.size(path) > 1, pairs).otherwise(F.array().cast("array<struct<src:bigint,dst:bigint>>"))
