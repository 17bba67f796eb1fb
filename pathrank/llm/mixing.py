"""Mixing sources to target weights: min-cost flow over membership patterns, then seeded documents.

Documents are aggregated by membership pattern (the set of sources that hold them). A flow
network routes each pattern's words, once per repetition, to the quotas of its sources;
repetitions cost more the later they come. Costs sit on the arcs that leave the origin
alone and grow with the repetition, so filling one repetition after the other, each time to
a maximum flow, gives the flow of least cost. A pattern's flow becomes whole repetitions of
all its documents and one more for those that come first in a seeded order.
"""

from __future__ import annotations

from collections import deque

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .shared import staged

WORD = "[^\\x20\\x09-\\x0D]+"


class Network:
    """Maximum flow by shortest augmenting levels; capacities may be raised between calls."""

    def __init__(self, nodes: int):
        self.out: list[list[int]] = [[] for _ in range(nodes)]
        self.to: list[int] = []
        self.room: list[int] = []

    def arc(self, a: int, b: int, capacity: int) -> int:
        for x, y, c in ((a, b, capacity), (b, a, 0)):
            self.out[x].append(len(self.to))
            self.to.append(y)
            self.room.append(c)
        return len(self.to) - 2

    def _levels(self, s: int, t: int) -> list[int]:
        level = [-1] * len(self.out)
        level[s] = 0
        queue = deque([s])
        while queue:
            a = queue.popleft()
            for e in self.out[a]:
                if self.room[e] > 0 and level[self.to[e]] < 0:
                    level[self.to[e]] = level[a] + 1
                    queue.append(self.to[e])
        return level if level[t] >= 0 else []

    def fill(self, s: int, t: int) -> None:
        while level := self._levels(s, t):
            at = [0] * len(self.out)
            path: list[int] = []
            node = s
            while True:
                if node == t:
                    least = min(self.room[e] for e in path)
                    for e in path:
                        self.room[e] -= least
                        self.room[e ^ 1] += least
                    path, node = [], s
                    continue
                while at[node] < len(self.out[node]):
                    e = self.out[node][at[node]]
                    if self.room[e] > 0 and level[self.to[e]] == level[node] + 1:
                        break
                    at[node] += 1
                else:
                    if node == s:
                        break
                    node = self.to[path.pop() ^ 1]
                    at[node] += 1
                    continue
                path.append(e)
                node = self.to[e]


def fair_targets(sizes: list[int], weights: list[float], total: float, most: float) -> list[float]:
    """Shares of `total` by weight, none above most * size; what is cut off is shared again by weight."""
    target = [0.0] * len(sizes)
    open_ = [i for i in range(len(sizes))]
    left = float(total)
    while open_:
        base = sum(weights[i] for i in open_)
        over = [i for i in open_ if left * weights[i] / base > most * sizes[i]]
        if not over:
            for i in open_:
                target[i] = left * weights[i] / base
            break
        for i in over:
            target[i] = float(most * sizes[i])
        left -= sum(target[i] for i in over)
        open_ = [i for i in open_ if i not in set(over)]
    return target


def route(patterns: list[tuple[tuple[int, ...], int]], quotas: list[int], repeats: int) -> list[int]:
    """Words that the least-cost flow takes from each pattern (its sources, its size)."""
    p = len(patterns)
    net = Network(p + len(quotas) + 2)
    s, t = p + len(quotas), p + len(quotas) + 1
    arcs = []
    for i, (members, _) in enumerate(patterns):
        arcs.append(net.arc(s, i, 0))
        for j in members:
            net.arc(i, p + j, 1 << 62)
    for j, quota in enumerate(quotas):
        net.arc(p + j, t, quota)
    for _ in range(repeats):
        for i, (_, size) in enumerate(patterns):
            net.room[arcs[i]] += size
        net.fill(s, t)
    return [net.room[a ^ 1] for a in arcs]


def mix(docs: DataFrame, sources: str = "array(source)", weights: tuple[float, ...] = (1, 2, 3), repeats: int = 3, seed: int = 17, max_patterns: int = 10_000, bucket_rows: int = 4096, id_col: str = "doc_id", text_col: str = "text", keep: list[str] | None = None) -> DataFrame:
    """One row per document: id, size, sources, source_size, target, taken, and its columns `keep` as a struct `kept`.

    `sources` is a SQL expression of the array of sources that hold a document (null is a
    source of its own). Sources in code point order, null last, weigh `weights` in turn and
    share the words of all documents; a target stops at `repeats` times its source's size.
    source_size and target are those of the document's first source. taken: the words that
    the mix takes from the document, a multiple of its size, `repeats` times it at most.
    Each pattern's total differs from its flow by half a document at most.

    Null texts have size 0 and give 0 words; repeated rows are documents of their own that
    come and go together; an empty table gives no rows. At most `max_patterns` different
    patterns are taken (they are collected); more raise ValueError.
    """
    spark = docs.sparkSession
    sized = docs.select(
        F.col(id_col).cast("bigint").alias(id_col),
        F.sort_array(F.array_distinct(F.expr(sources))).alias("sources"),
        F.coalesce(F.regexp_count(F.col(text_col).cast("string"), F.lit(WORD)), F.lit(0)).cast("bigint").alias("size"),
        *([F.struct(*keep).alias("kept")] if keep else []),
    )
    sized = staged(sized, "mix-sizes")
    found = sized.groupBy("sources").agg(F.sum("size").alias("size"), F.count("*").alias("n")).limit(max_patterns + 1).collect()
    if len(found) > max_patterns:
        raise ValueError(f"more than {max_patterns} membership patterns")
    order = sorted({s for r in found for s in r["sources"] or []}, key=lambda s: (s is None, s or ""))
    number = {s: i for i, s in enumerate(order)}
    patterns = [(tuple(number[s] for s in r["sources"] or []), r["size"]) for r in found]
    held = [0] * len(order)
    for members, size in patterns:
        for j in members:
            held[j] += size
    target = fair_targets(held, [weights[i % len(weights)] for i in range(len(order))], sum(s for _, s in patterns), repeats)
    flow = route(patterns, [round(x) for x in target], repeats)

    rows = []
    for r, (members, size), words in zip(found, patterns, flow, strict=True):
        first = min(members) if members else None
        rows.append((r["sources"], words // size if size else 0, words % size if size else 0, max(1, -(-r["n"] // bucket_rows)), held[first] if members else 0, target[first] if members else 0.0))
    plan = spark.createDataFrame(rows, "sources array<string>, whole bigint, rest bigint, buckets bigint, source_size bigint, target double")
    place = F.shiftrightunsigned(F.xxhash64(F.lit(seed), F.col(id_col)), 11) / float(1 << 53)
    placed = sized.join(F.broadcast(plan), sized["sources"].eqNullSafe(plan["sources"])).drop(plan["sources"]).withColumn("place", place)
    placed = placed.withColumn("bucket", F.floor(F.col("place") * F.col("buckets")))

    steps = placed.where("rest > 0").groupBy("sources", "bucket", "rest").agg(F.sum("size").alias("words"))
    below = F.sum("words").over(Window.partitionBy("sources").orderBy("bucket"))
    edge = steps.withColumn("upto", below).where("upto > rest").groupBy("sources").agg(F.min("bucket").alias("edge"), F.min_by(F.col("upto") - F.col("words"), "bucket").alias("before"))
    cut = placed.join(F.broadcast(edge.withColumnRenamed("sources", "edge_sources")), F.col("sources").eqNullSafe(F.col("edge_sources")), "left").drop("edge_sources")
    near = Window.partitionBy("sources").orderBy("place", id_col, "size").rowsBetween(Window.unboundedPreceding, -1)
    inside = cut.where("bucket = edge").withColumn("ahead", F.col("before") + F.coalesce(F.sum("size").over(near), F.lit(0)))
    inside = inside.withColumn("extra", F.col("ahead") + F.col("size") / 2 <= F.col("rest"))
    outside = cut.where("edge is null or bucket <> edge").withColumn("extra", F.coalesce(F.col("bucket") < F.col("edge"), F.lit(False)))
    columns = [id_col, "size", "sources", "source_size", "target", (F.col("size") * (F.col("whole") + F.col("extra").cast("bigint"))).alias("taken"), *(["kept"] if keep else [])]
    return outside.select(columns).union(inside.select(columns))
