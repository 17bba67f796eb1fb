"""Split-hub placement: short neighbour lists whole, those of hubs dealt over shards.

A slot is a stored row (v, shard): a whole list, or one shard of a hub's list.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions.paths import locate
from ..plans.staging import bucketed, staged

NEVER = 1 << 62
RANGE = 65_536


@dataclass
class SplitGraph:
    slots: DataFrame  # v, shard, d, is_hub, nb [, kinds] [, weights] [, nb_hub]
    hubs: DataFrame  # v, d, shards, offset
    degrees: DataFrame  # v, d
    n: int
    m: int
    hub_degree: int
    shards: int | str
    n_hubs: int = 0
    extra: dict = field(default_factory=dict)


def canonical(pairs: DataFrame, src: str = "src", dst: str = "dst") -> DataFrame:
    """Edges once each, src below dst; null ends and loops go."""
    return pairs.where(F.col(src) != F.col(dst)).select(F.least(src, dst).alias("src"), F.greatest(src, dst).alias("dst")).distinct()


def symmetrised(edges: DataFrame, *more: str) -> DataFrame:
    """Each edge in both directions as (v, u)."""
    return edges.select(F.col("src").alias("v"), F.col("dst").alias("u"), *more).union(edges.select(F.col("dst"), F.col("src"), *more))


def degrees(edges: DataFrame) -> DataFrame:
    return symmetrised(edges).groupBy("v").agg(F.count("*").alias("d"))


def hubs(degrees_: DataFrame, hub_degree: int, shards: int | str = 16, offset: str = "rotating", cap: int = 65_536) -> DataFrame:
    """Vertices of `hub_degree` neighbours or more: v, d, their number of shards and where dealing starts.

    shards: a number for all, or 'adaptive': as many as keep a shard at `cap` entries.
    """
    count = F.ceil(F.col("d") / cap).cast("int") if shards == "adaptive" else F.lit(shards).cast("int")
    start = F.pmod("v", "shards").cast("int") if offset == "rotating" else F.lit(0)
    return degrees_.where(F.col("d") >= hub_degree).withColumn("shards", count).withColumn("offset", start)


def indexed(both: DataFrame, *more: str) -> DataFrame:
    """(v, u, i): u's place in v's ascending list.

    Numbered within ranges of u and moved by the entries of the ranges before, so that no
    task sorts a whole hub.
    """
    ranged = both.withColumn("part", F.floor(F.col("u") / RANGE))
    sizes = ranged.groupBy("v", "part").agg(F.count("*").alias("size"))
    before = sizes.select("v", "part", (F.sum("size").over(Window.partitionBy("v").orderBy("part")) - F.col("size")).alias("before"))
    place = F.row_number().over(Window.partitionBy("v", "part").orderBy("u")) - 1
    return ranged.withColumn("place", place).join(before, ["v", "part"]).select("v", "u", (F.col("before") + F.col("place")).alias("i"), *more)


def split(edges: DataFrame, n: int, hub_degree: int = 64, shards: int | str = 16, offset: str = "rotating", cap: int = 65_536, kinds: DataFrame | None = None, weight: str | None = None, m: int | None = None, hub_lookup: str = "broadcast", buckets: int | None = None) -> SplitGraph:
    """The split-hub graph of canonical edges on vertices 0..n-1.

    kinds (v, kind): kinds of the neighbours are kept beside each list. weight: a BIGINT
    column of `edges` that is kept likewise. hub_lookup 'inline' keeps the degree of each
    neighbour that is a hub (0 otherwise) beside the list, so steps need no join with the hubs.
    Slots are stored once in `buckets` by vertex and shard (default: one per shuffle partition)
    and stay there: steps send walks to them.
    """
    if hub_lookup not in ("broadcast", "inline"):
        raise ValueError("hub_lookup is 'broadcast' or 'inline'")
    if offset not in ("none", "rotating"):
        raise ValueError("offset is 'none' or 'rotating'")
    if shards != "adaptive" and int(shards) < 1:
        raise ValueError("there is one shard at least")
    more = [weight] if weight else []
    both = symmetrised(edges, *more)
    counted = staged(both.groupBy("v").agg(F.count("*").alias("d")), "degrees")
    held = staged(hubs(counted, hub_degree, shards, offset, cap), "hubs")
    listed = indexed(both, *more)
    if kinds is not None:
        listed = listed.join(kinds.select(F.col("v").alias("u"), "kind"), "u")
    inline = hub_lookup == "inline"
    if inline:
        more = [*more, "u_hub"]
        listed = listed.join(held.select(F.col("v").alias("u"), F.col("d").alias("u_hub")), "u", "left")
    place = listed.join(held.drop("d"), "v", "left")
    shard, local = locate(F.col("i"), F.coalesce("shards", F.lit(1)), F.coalesce("offset", F.lit(0)))
    entry = F.struct(local.alias("at"), "u", *(["kind"] if kinds is not None else []), *([F.col(weight).cast("bigint").alias("w")] if weight else []), *([F.coalesce("u_hub", F.lit(0)).alias("h")] if inline else []))
    rows = place.select("v", shard.alias("shard"), entry.alias("e")).groupBy("v", "shard").agg(F.sort_array(F.collect_list("e")).alias("e"))
    columns = [F.col("e.u").alias("nb")] + ([F.col("e.kind").alias("kinds")] if kinds is not None else []) + ([F.col("e.w").alias("weights")] if weight else []) + ([F.col("e.h").alias("nb_hub")] if inline else [])
    slots = rows.join(counted, "v").select("v", "shard", "d", (F.col("d") >= hub_degree).alias("is_hub"), *columns)
    buckets = buckets or int(edges.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return SplitGraph(bucketed(slots, "slots", ("v", "shard"), buckets), held, counted, n, edges.count() if m is None else m, hub_degree, shards, held.count(), {"inline": inline, "offset": offset, "cap": cap})


def shard_sizes(graph: SplitGraph, partitions: int) -> DataFrame:
    """Entries stored per shard place of hubs, and of whole lists by hash of the vertex: (kind, place, entries)."""
    hub = graph.slots.where("is_hub").select(F.lit("hub").alias("kind"), F.col("shard").cast("bigint").alias("place"), F.size("nb").alias("size"))
    plain = graph.slots.where("not is_hub").select(F.lit("plain").alias("kind"), F.pmod("v", F.lit(partitions)).alias("place"), F.size("nb").alias("size"))
    return hub.union(plain).groupBy("kind", "place").agg(F.sum("size").cast("bigint").alias("entries"))
