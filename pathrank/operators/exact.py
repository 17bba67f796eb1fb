"""Exact answers for small graphs: bounded simple-path centrality and betweenness."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.draws import draw
from ..plans.staging import staged
from .placement import symmetrised


def _lists(edges: DataFrame) -> DataFrame:
    return staged(symmetrised(edges).groupBy("v").agg(F.sort_array(F.collect_list("u")).alias("nb")), "lists")


def _last(now: DataFrame, both: DataFrame, size: int) -> DataFrame:
    """(v, p): how often one step more from the prefixes of `size` vertices ends at v, none of these steps written out.

    Each neighbour of a prefix's end gets the same share; those on the prefix itself are taken off again.
    """
    before = F.slice("path", 1, size - 1) if size > 1 else F.array().cast("array<bigint>")
    if size <= 2:
        met = now.select("cur", "p", before.alias("met"))
    else:  # the vertex before the end is a neighbour; older ones are looked up
        older = now.select("cur", "path", "p", F.posexplode(before).alias("at", "u")).join(both.select(F.col("v").alias("cur"), "u", F.lit(True).alias("near")), ["cur", "u"], "left")
        met = older.where(F.col("near") | (F.col("at") == size - 2)).groupBy("path").agg(F.first("cur").alias("cur"), F.first("p").alias("p"), F.collect_list("u").alias("met"))
    degree = both.groupBy(F.col("v").alias("cur")).agg(F.count("*").alias("d"))
    shares = staged(met.join(degree, "cur").where(F.col("d") > F.size("met")).select("cur", (F.col("p") / (F.col("d") - F.size("met"))).alias("share"), "met"), "shares")
    given = shares.groupBy(F.col("cur").alias("v")).agg(F.sum("share").alias("all"))
    back = shares.select(F.col("cur").alias("v"), F.explode("met").alias("u"), "share").groupBy("v", "u").agg(F.sum("share").alias("back"))
    each = both.join(given, "v").join(back, ["v", "u"], "left")
    return each.groupBy(F.col("u").alias("v")).agg(F.sum(F.col("all") - F.coalesce("back", F.lit(0.0))).alias("p"))


def kpath(edges: DataFrame, kappa: int, count_source: bool = True, length_unit: str = "vertices") -> DataFrame:
    """(v, centrality): expected number of starts per vertex whose path, of a length uniform in 1..kappa, passes v.

    Every simple path prefix but the longest is enumerated with its probability; the last step is summed up by
    edges. A vertex at place j of a prefix is reached by all lengths from j on, so one sum over the prefixes is enough.
    """
    if kappa < 1:
        raise ValueError("kappa starts at 1")
    lists = _lists(edges)
    now = lists.select(F.col("v").alias("cur"), F.array("v").alias("path"), F.lit(1.0).alias("p"))
    shift = 1 if length_unit == "edges" else 0
    parts = []
    for place in range(1, kappa + shift + 1):
        weight = min(kappa, kappa + shift - place + 1) / kappa
        if place == kappa + shift > 1:
            both = staged(symmetrised(edges), "both")
            parts.append(_last(now, both, place - 1).select("v", (F.col("p") * weight).alias("c")))
            break
        if place > 1 or count_source:
            parts.append(now.groupBy(F.col("cur").alias("v")).agg(F.sum(F.col("p") * weight).alias("c")))
        if place < kappa + shift - 1:
            left = now.join(lists.withColumnRenamed("v", "cur"), "cur").withColumn("left", F.array_except("nb", "path"))
            step = left.select("path", (F.col("p") / F.size("left")).alias("p"), F.explode("left").alias("cur"))
            now = staged(step.select("cur", F.array_append("path", F.col("cur")).alias("path"), "p"), "prefixes")
    every = lists.select("v", F.lit(0.0).alias("c"))
    for x in parts:
        every = every.union(x)
    return every.groupBy("v").agg(F.sum("c").alias("centrality"))


#: Bytes of a core's lists up to which they are sent to every executor and each source is worked on in memory.
CORE_BYTES = 64 << 20


def _folded(both: DataFrame) -> tuple[DataFrame, DataFrame, list[DataFrame]]:
    """Vertices of one neighbour go into it, round by round, while a hundredth of those left and more go.

    Gives the edges (v, u) and vertices (v, w, squares) left, and (v, up, w, squares) of each round. w: the
    vertices that one stands for, itself included; squares: the sum of the squares of what hangs at it.
    """
    left = staged(both.select("v").distinct().select("v", F.lit(1).cast("bigint").alias("w"), F.lit(0.0).alias("squares")), "left")
    n, rounds = left.count(), []
    while True:
        ends = staged(both.groupBy("v").agg(F.count("*").alias("d"), F.max("u").alias("up")).where("d = 1").select("v", "up"), "ends")
        pairs = ends.where("v > up").select(F.col("up").alias("v"), F.col("v").alias("up"))  # of two ends that have but each other the smaller stays
        gone = staged(left.join(ends.join(pairs, ["v", "up"], "left_anti"), "v").select("v", "up", "w", "squares"), "gone")
        count = gone.count()
        if not count or count * 100 < n:
            return both, left, rounds
        rounds.append(gone)
        edges = gone.select("v", F.col("up").alias("u")).union(gone.select("up", "v"))
        both = staged(both.join(edges, ["v", "u"], "left_anti"), "both")
        taken = gone.groupBy(F.col("up").alias("v")).agg(F.sum("w").alias("more"), F.sum(F.col("w").cast("double") * F.col("w")).alias("hung"))
        grown = left.join(gone, "v", "left_anti").join(taken, "v", "left")
        left = staged(grown.select("v", (F.col("w") + F.coalesce("more", F.lit(0))).alias("w"), (F.col("squares") + F.coalesce("hung", F.lit(0.0))).alias("squares")), "left")
        n -= count


def _merged(both: DataFrame, left: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Vertices of the same neighbours as one class, named after its smallest.

    Gives the edges (v, u) between classes, the classes (v, k, w, pairs, d) and the members (v, c). k: its vertices;
    w: all that they stand for; pairs: pairs of vertices that two of its members stand for; d: neighbours of each member.
    """
    lists = both.groupBy("v").agg(F.sort_array(F.collect_list("u")).alias("nb"))
    alike = lists.groupBy("nb").agg(F.collect_list("v").alias("members")).select(F.array_min("members").alias("c"), F.size("nb").alias("d"), F.explode("members").alias("v"))
    members = staged(alike, "members")
    w = F.col("w").cast("double")
    classes = members.join(left, "v").groupBy(F.col("c").alias("v")).agg(F.count("*").alias("k"), F.sum("w").alias("w"), ((F.sum(w) * F.sum(w) - F.sum(w * w)) / 2).alias("pairs"), F.first("d").alias("d"))
    classes = staged(classes, "classes")
    edges = both.join(classes.select("v"), "v", "left_semi").join(classes.select(F.col("v").alias("u")), "u", "left_semi").select("v", "u")
    return staged(edges, "core"), classes, members.select("v", "c")


def _by_joins(both: DataFrame, classes: DataFrame, first: DataFrame) -> DataFrame:
    """(v, gain, reach) over the sources `first` (s, v, paths, level): paths are counted level by level, then dependencies go back."""
    held = classes.select("v", "k", "w")
    levels = [staged(first, "level")]
    seen = levels[0].select("s", "v")
    while True:
        many = levels[-1].join(held, "v").withColumn("paths", F.col("paths") * F.when(F.col("level") == 0, 1).otherwise(F.col("k")))
        grown = many.join(both, "v").groupBy("s", F.col("u").alias("v")).agg(F.sum("paths").alias("paths"))
        fresh = staged(grown.join(seen, ["s", "v"], "left_anti").select("s", "v", "paths", F.lit(len(levels)).alias("level")), "level")
        if not fresh.limit(1).count():
            break
        levels.append(fresh)
        seen = seen.union(fresh.select("s", "v"))
    weight = held.select(F.col("v").alias("s"), F.col("w").alias("ws"))
    total = seen.join(held, "v").groupBy("s").agg(F.sum("w").alias("reach")).select(F.col("s").alias("v"), F.lit(0.0).alias("gain"), "reach")
    below = None
    for here in reversed(levels[1:]):
        if below is None:
            own = here.withColumn("gain", F.lit(0.0))
        else:
            back = below.join(held, "v").join(both, "v").select("s", F.col("u").alias("v"), ((F.col("w") + F.col("k") * F.col("gain")) / F.col("paths")).alias("share"))
            shares = back.groupBy("s", "v").agg(F.sum("share").alias("share"))
            own = here.join(shares, ["s", "v"], "left").select("s", "v", "paths", "level", F.coalesce(F.col("share") * F.col("paths"), F.lit(0.0)).alias("gain"))
        below = staged(own, "gains")
        total = total.union(below.join(weight, "s").select("v", F.col("gain") * F.col("ws"), F.lit(None).cast("bigint")))
    return total.groupBy("v").agg(F.sum("gain").alias("gain"), F.max("reach").alias("reach"))


def _dependencies(s: int, start: np.ndarray, nb: np.ndarray, k: np.ndarray, w: np.ndarray) -> tuple[np.ndarray, float]:
    """What the vertices of each class lie between from a vertex of class s to all others, and how many vertices s reaches."""
    paths, gain, seen = np.zeros(len(k)), np.zeros(len(k)), np.zeros(len(k), bool)
    paths[s], seen[s], front, steps = 1.0, True, np.array([s]), []
    while len(front):
        sizes = start[front + 1] - start[front]
        at = np.repeat(np.arange(len(front)), sizes)
        to = nb[np.arange(len(at)) + np.repeat(start[front] - np.cumsum(sizes) + sizes, sizes)]
        fresh = ~seen[to]
        at, to = at[fresh], to[fresh]
        many = paths[front] * (k[front] if steps else 1.0)
        after, place = np.unique(to, return_inverse=True)
        paths[after] = np.bincount(place, many[at], len(after))
        seen[after] = True
        steps.append((front, at, to))
        front = after
    for front, at, to in reversed(steps[1:]):
        gain[front] = paths[front] * np.bincount(at, (w[to] + k[to] * gain[to]) / paths[to], len(front))
    return gain, w[seen].sum()


def _in_memory(both: DataFrame, classes: DataFrame) -> DataFrame:
    """(v, gain, reach) over all sources, each of them worked on by one task that holds the whole core."""
    spark = both.sparkSession
    held = classes.select("v", "k", "w").orderBy("v").toArrow()
    ids = held.column("v").to_numpy()
    rows = both.toArrow()
    v, u = (np.searchsorted(ids, rows.column(c).to_numpy()) for c in ("v", "u"))
    start = np.concatenate(([0], np.cumsum(np.bincount(v, minlength=len(ids)))))
    core = spark.sparkContext.broadcast((ids, start, u[np.argsort(v, kind="stable")], held.column("k").to_numpy().astype(float), held.column("w").to_numpy().astype(float)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, start, nb, k, w = core.value
        total, reach = np.zeros(len(ids)), np.full(len(ids), -1)
        for batch in batches:
            for s in batch.column(0).to_numpy():
                gain, reach[s] = _dependencies(s, start, nb, k, w)
                total += w[s] * gain
        told = np.flatnonzero((total > 0) | (reach >= 0))
        yield pa.RecordBatch.from_arrays([pa.array(ids[told]), pa.array(total[told]), pa.array(reach[told])], ["v", "gain", "reach"])

    parts = max(1, min(len(ids), 8 * spark.sparkContext.defaultParallelism))
    sources = spark.range(0, len(ids), 1, parts)
    return sources.mapInArrow(run, "v bigint, gain double, reach bigint").groupBy("v").agg(F.sum("gain").alias("gain"), F.max("reach").alias("reach"))


def betweenness(edges: DataFrame, sources: int | None = None, normalized: bool = False, seed: int = 7) -> DataFrame:
    """(v, betweenness): each pair of other vertices counts the share of its shortest paths through v, once per pair.

    All sources: trees that hang at the rest are folded into their roots, vertices of the same neighbours into
    one; shortest paths are searched among what is left, with the weights of what was folded.
    sources: only that many, drawn at random by `seed`; values are scaled up to all. No edges give no rows.
    """
    both = staged(symmetrised(edges), "both")
    every = both.select("v").distinct()
    n = every.count()
    scale = 1 / max(1.0, (n - 1) * (n - 2) / 2) if normalized else 1.0
    if sources is not None:
        first = every.select(F.col("v").alias("s"), "v", F.lit(1.0).alias("paths"), F.lit(0).alias("level"))
        first = first.orderBy(draw("md5", seed, F.col("s"), F.lit("B"), 0), "s").limit(sources)
        single = every.select("v", F.lit(1).cast("bigint").alias("k"), F.lit(1).cast("bigint").alias("w"))
        found = every.join(_by_joins(both, single, first), "v", "left")
        return found.select("v", (F.coalesce("gain", F.lit(0.0)) * (0.5 * n / sources * scale)).alias("betweenness"))
    both, left, rounds = _folded(both)
    core, classes, members = _merged(both, left)
    if 8 * (classes.count() + 1 + core.count()) <= CORE_BYTES:
        found = _in_memory(core, classes)
    else:
        found = _by_joins(core, classes, classes.select(F.col("v").alias("s"), "v", F.lit(1.0).alias("paths"), F.lit(0).alias("level")))
    near = core.join(classes.select(F.col("v").alias("u"), (F.col("pairs") / F.col("d")).alias("share")), "u").groupBy("v").agg(F.sum("share").alias("share"))
    found = found.join(near, "v").select(F.col("v").alias("c"), (F.col("gain") / 2 + F.col("share")).alias("gain"), "reach")
    known = left.join(members.join(found, "c"), "v", "left").select("v", "w", "squares", F.coalesce("gain", F.lit(0.0)).alias("gain"), F.coalesce("reach", "w").alias("size"))
    known = total = staged(known, "known")
    for gone in reversed(rounds):  # what hangs at a vertex lies in a part of its size
        known = staged(gone.join(total.select(F.col("v").alias("up"), "size"), "up").select("v", "w", "squares", F.lit(0.0).alias("gain"), "size"), "known")
        total = total.union(known)
    hung, rest = (F.col("w") - 1).cast("double"), F.col("size") - F.col("w")
    return total.select("v", ((F.col("gain") + (hung * hung - F.col("squares")) / 2 + hung * rest) * scale).alias("betweenness"))
