"""One superstep: every live walk meets the slot that it is addressed to and moves by one vertex at most.

Frontier columns: walk, len, path, cur, attempt, and for a walk at a hub hd, hs, ho (its
degree, shards and start of dealing; null elsewhere), and source.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.draws import RESTART, draw
from ..functions.paths import locate
from ..plans.planner import Policy

STATE = ["walk", "len", "path", "cur", "attempt", "hd", "hs", "ho", "source"]


def addressed(frontier: DataFrame, seed: int, backend: str) -> DataFrame:
    """Adds shard and local: a hub's edge is drawn before the walk travels, so it goes to the shard that holds it."""
    index = F.pmod(draw(backend, seed, F.col("walk"), F.size("path"), F.col("attempt")), F.col("hd"))
    shard, local = locate(index, F.coalesce("hs", F.lit(1)), F.coalesce("ho", F.lit(0)))
    return frontier.withColumn("shard", F.coalesce(shard, F.lit(0))).withColumn("local", local)


def rejects(d: Column, size: Column, policy: Policy) -> Column:
    """Whether a plain vertex draws from its whole list: more neighbours than the path has vertices, and few draws to expect."""
    seen = size - 1 if policy.tight else size
    left = policy.max_draws * (d - seen)
    return (d > size) & ((d <= left) if policy.inclusive else (d < left))


def _weighted(pool: Column, at: Column) -> Column:
    """The vertex of `pool` (structs u, w) at which the running weight first exceeds at mod the total."""
    total = F.aggregate(pool, F.lit(0).cast("bigint"), lambda a, x: a + x["w"])
    start = F.struct(F.lit(0).cast("bigint").alias("sum"), F.lit(None).cast("bigint").alias("u"))
    step = lambda s, x: F.struct((s["sum"] + x["w"]).alias("sum"), F.coalesce(s["u"], F.when(s["sum"] + x["w"] > F.pmod(at, total), x["u"])).alias("u"))
    return F.aggregate(pool, start, step, lambda s: s["u"])


def chosen(met: DataFrame, policy: Policy, seed: int, backend: str, pattern: list[str] | None = None, weighted: bool = False) -> DataFrame:
    """Adds next (null: none), retry, used (draws made) and branch to walks joined with their slots."""
    size = F.size("path")

    def u(attempt) -> Column:
        return draw(backend, seed, F.col("walk"), size, attempt)

    def unseen(x: Column) -> Column:
        return F.when(~F.array_contains("path", x), x) if policy.simple else x

    if pattern is not None or weighted:
        both = F.arrays_zip(F.col("nb").alias("u"), *([F.col("kinds").alias("k")] if pattern is not None else []), *([F.col("weights").alias("w")] if weighted else []))
        wanted = F.get(F.array(*map(F.lit, pattern)), F.pmod(size, F.lit(len(pattern)))) if pattern is not None else None
        pool = F.filter(both, lambda x: ~F.array_contains("path", x["u"]) & ((x["k"] == wanted) if pattern is not None else F.lit(True)))
        pooled = met.withColumn("pool", pool)
        pick = _weighted(F.col("pool"), u(0)) if weighted else F.get("pool", F.pmod(u(0), F.size("pool")).cast("int"))["u"]
        return pooled.withColumn("next", F.when(F.size("pool") > 0, pick)).drop("pool").withColumns({"retry": F.lit(False), "used": F.lit(1), "branch": F.when(F.col("next").isNull(), "dead_end").otherwise("scan")})

    hub_pick = unseen(F.get("nb", F.col("local").cast("int")))
    draws = [unseen(F.get("nb", F.pmod(u(F.col("attempt") + b), F.col("d")).cast("int"))) for b in range(policy.batch)]
    routed = met.withColumn("branch", F.when(F.col("is_hub"), "hub").when(rejects(F.col("d"), size, policy) | F.lit(not policy.simple), "reject").otherwise("scan"))
    listed = routed.withColumn("left", F.when(F.col("branch") == "scan", F.array_except("nb", "path")))
    tried = F.coalesce(*draws)
    used = F.coalesce(*[F.when(x.isNotNull(), b + 1) for b, x in enumerate(draws)], F.lit(policy.batch))
    scan_pick = F.when(F.size("left") > 0, F.get("left", F.pmod(u(0), F.size("left")).cast("int")))
    picked = listed.withColumn("next", F.when(F.col("branch") == "hub", hub_pick).when(F.col("branch") == "reject", tried).otherwise(scan_pick))
    counted = picked.withColumn("used", F.when(F.col("branch") == "reject", used).otherwise(1))
    dead = (F.col("branch") == "scan") & F.col("next").isNull()
    return counted.withColumn("retry", F.col("next").isNull() & (F.col("branch") != "scan")).withColumn("branch", F.when(dead, "dead_end").otherwise(F.col("branch"))).drop("left")


def settled(picked: DataFrame, hubs: DataFrame | None, seed: int, backend: str, restart: int = 0, dealt: dict | None = None) -> DataFrame:
    """The frontier after the step, with done, early and arrived; `hubs` is None where no vertex is a hub.

    dealt: how hubs are dealt (shards, cap, offset) where their degrees lie beside the lists.

    restart: per cent of steps at which the walk goes back to its source instead.
    """
    if restart:
        back = F.pmod(draw(backend, seed, F.col("walk"), RESTART, F.size("path")), F.lit(100)) < restart
        picked = picked.withColumn("next", F.when(back, F.col("source")).otherwise(F.col("next"))).withColumn("retry", F.col("retry") & ~back)
    path = F.when(F.col("next").isNotNull(), F.array_append("path", F.col("next"))).otherwise(F.col("path"))
    moved = picked.select(
        "walk",
        "len",
        path.alias("path"),
        F.coalesce("next", "cur").alias("cur"),
        F.when(F.col("retry"), F.col("attempt") + F.col("used")).otherwise(0).alias("attempt"),
        "source",
        "branch",
        "used",
        "shard",
        F.col("cur").alias("at"),
        F.col("next").alias("arrived"),
        (F.col("next").isNull() & ~F.col("retry")).alias("early"),
        *(["hd", "nb", "nb_hub"] if dealt else []),
    )
    moved = moved.withColumn("done", F.col("early") | (F.size("path") >= F.col("len")))
    if not dealt:
        return with_hubs(moved, hubs)
    beside = F.get("nb_hub", (F.array_position("nb", F.col("arrived")) - 1).cast("int"))
    moved = moved.withColumn("hd", F.when(F.col("arrived").isNotNull(), F.nullif(beside, F.lit(0))).otherwise(F.col("hd"))).drop("nb", "nb_hub")
    count = F.ceil(F.col("hd") / dealt["cap"]) if dealt["shards"] == "adaptive" else F.lit(dealt["shards"])
    moved = moved.withColumn("hs", F.when(F.col("hd").isNotNull(), count.cast("int")))
    return moved.withColumn("ho", F.when(F.col("hd").isNotNull(), F.pmod("cur", "hs").cast("int") if dealt["offset"] == "rotating" else F.lit(0)))


def with_hubs(frontier: DataFrame, hubs: DataFrame | None) -> DataFrame:
    """Adds hd, hs, ho of the vertex that each walk stands at."""
    if hubs is None:
        none = F.lit(None)
        return frontier.withColumns({"hd": none.cast("bigint"), "hs": none.cast("int"), "ho": none.cast("int")})
    side = hubs.select(F.col("v").alias("cur"), F.col("d").alias("hd"), F.col("shards").alias("hs"), F.col("offset").alias("ho"))
    return frontier.join(side, "cur", "left")
