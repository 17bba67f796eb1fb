"""Random simple paths in bulk: seeds, supersteps, tallies, and the engines.

Engines: split_hub (hubs dealt over shards), placed_reject and placed_scan (whole lists by
vertex, with and without rejection), edge_index (one stored row per list entry), broadcast
(the whole graph at every executor, no shuffle until the counts) and block (slots packed
into blocks; a walk moves on while its next slot lies in its block).
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

from ..functions.draws import LENGTH, SOURCE, draw, draws
from ..plans import planner
from ..plans.planner import Policy
from ..plans.staging import bucketed, discard, new_path, staged
from . import placement
from .placement import NEVER, SplitGraph
from .steps import STATE, addressed, chosen, settled, with_hubs
from .walkers import Hubs, Slots, Walks, addresses, advance

WALKS = "walk bigint, len int, path array<bigint>, ended_early boolean"
ENGINES = ("split_hub", "placed_reject", "placed_scan", "edge_index", "broadcast", "block")


def build(engine: str, edges: DataFrame, n: int, hub_degree: int = 64, shards: int | str = 16, offset: str = "rotating", **more) -> SplitGraph:
    """The graph as the engine stores it."""
    if engine not in ENGINES:
        raise ValueError(f"unknown engine {engine}")
    if engine in ("placed_reject", "placed_scan"):
        return placement.split(edges, n, NEVER, 1, "none", **more)
    if engine == "edge_index":
        return placement.split(edges, n, 0, "adaptive", "none", cap=1, **more)
    return placement.split(edges, n, hub_degree, shards, offset, **more)


def policy_of(engine: str, policy: Policy) -> Policy:
    """What the engine makes of the policy: the baselines always or never reject, edge_index wherever it ends."""
    if engine == "placed_scan":
        return replace(policy, max_draws=1.0)
    return replace(policy, max_draws=float(1 << 40)) if engine == "edge_index" else policy


def seeds(spark: SparkSession, n: int, kappa: int, start: int, end: int, seed: int, backend: str, length: str = "uniform", source: int | None = None) -> DataFrame:
    """(walk, len, source): vertices to visit, uniform in 1..kappa ('edges': in 2..kappa + 1; 'fixed': all kappa), and sources, uniform (or one given)."""
    if length not in ("uniform", "edges", "fixed"):
        raise ValueError("length is 'uniform', 'edges' or 'fixed'")
    walk = F.col("id").alias("walk")
    least = 2 if length == "edges" else 1
    count = F.lit(kappa).cast("int") if length == "fixed" else (F.pmod(draw(backend, seed, F.col("id"), LENGTH, 0), F.lit(kappa)) + least).cast("int")
    first = F.pmod(draw(backend, seed, F.col("id"), SOURCE, 0), F.lit(n)) if source is None else F.lit(source).cast("bigint")
    return spark.range(start, end).select(walk, count.alias("len"), first.alias("source"))


def _check(graph: SplitGraph, kappa: int, samples: int, allow_small_hubs: bool) -> None:
    if kappa < 1 or samples < 0 or graph.n < 1:
        raise ValueError("kappa and the vertices start at 1, samples at 0")
    if graph.hub_degree < kappa - 1 and not allow_small_hubs:
        raise ValueError("hub_degree must be kappa - 1 or more, or a hub might have no unvisited neighbour: allow_small_hubs checks for it")


def _exhausted(front: DataFrame, slots: DataFrame, seed: int, backend: str) -> DataFrame:
    """Walks at hubs of no more neighbours than they have vertices: all shards of these hubs, and of no others, are looked through."""
    here = front.select(F.col("cur").alias("v")).distinct()
    lists = slots.join(here, "v", "left_semi").select(F.col("v").alias("cur"), F.explode("nb").alias("u"))
    near = front.select("walk", "cur", "path").join(lists, "cur").where(~F.array_contains("path", F.col("u")))
    left = near.groupBy("walk").agg(F.sort_array(F.collect_list("u")).alias("left"))  # at most len entries: the hub has no more
    pick = F.get("left", F.pmod(draw(backend, seed, F.col("walk"), F.size("path"), 0), F.size("left")).cast("int"))
    out = front.join(left, "walk", "left").withColumn("next", pick).drop("left")
    return out.withColumns({"retry": F.lit(False), "used": F.lit(1), "branch": F.when(F.col("next").isNull(), "dead_end").otherwise("scan")})


def _kept(frontier: DataFrame, paths: list[str]) -> tuple[DataFrame, int]:
    """The staged frontier and how many walks go on, counted while it is written; its place is added to `paths`."""
    seen = Observation()
    paths.append(new_path(frontier.sparkSession, "frontier"))
    out = staged(frontier.observe(seen, F.sum((~F.col("done")).cast("bigint")).alias("live")), path=paths[-1])
    return out, seen.get["live"] or 0


def _relational(graph: SplitGraph, first: DataFrame, policy: Policy, seed: int, backend: str, restart: int, pattern, weighted: bool, allow_small_hubs: bool, paths: list[str]):
    """Yields the staged frontier after each superstep, finished walks included.

    Walks are sent to the bucket of their slot and wait there in a hash table while the slots
    pass by, in the order in which they are stored: lists are neither exchanged nor sorted.
    """
    hubs = graph.hubs if graph.n_hubs else None
    if hubs is not None and graph.n_hubs <= planner.BROADCAST_HUBS:
        hubs = F.broadcast(hubs)
    begin = first.select("walk", "len", F.array("source").alias("path"), F.col("source").alias("cur"), F.lit(0).alias("attempt"), "source")
    begin = with_hubs(begin, hubs).withColumns({"early": F.lit(False), "done": F.col("len") <= 1, "arrived": F.col("source"), "branch": F.lit("seed"), "used": F.lit(0), "shard": F.lit(0), "at": F.col("source")})
    now, live_walks = _kept(begin, paths)
    yield now
    dealt = {**graph.extra, "shards": graph.shards} if graph.extra.get("inline") and not restart else None
    columns = ["v", "shard", "d", "is_hub", "nb"] + (["nb_hub"] if dealt else []) + (["kinds"] if pattern is not None else []) + (["weights"] if weighted else [])
    slots = graph.slots.select(columns)
    while live_walks:
        live = now.where("not done").select(STATE)
        small = F.col("hd").isNotNull() & (F.col("hd") <= F.size("path")) if allow_small_hubs and policy.simple else F.lit(False)
        aimed = addressed(live.where(~small), seed, backend)
        met = aimed.hint("shuffle_hash").join(slots.withColumnRenamed("v", "cur"), ["cur", "shard"], "left")
        met = met.withColumn("nb", F.coalesce("nb", F.array().cast("array<bigint>"))).withColumn("d", F.coalesce("d", F.lit(0))).withColumn("is_hub", F.coalesce("is_hub", F.lit(False)))
        picked = chosen(met, policy, seed, backend, pattern, weighted)
        keep = [*STATE, "shard", "next", "retry", "used", "branch", *(["nb", "nb_hub"] if dealt else [])]
        picked = picked.select(keep)
        if allow_small_hubs and policy.simple and dealt:
            raise ValueError("small hubs need the lookup by join")
        if allow_small_hubs and policy.simple:
            picked = picked.unionByName(_exhausted(live.where(small), slots, seed, backend).withColumn("shard", F.lit(0)).select(keep))
        now, live_walks = _kept(settled(picked, hubs, seed, backend, restart, dealt), paths)
        yield now


def csr(graph: SplitGraph, limit: int | None = None) -> tuple[np.ndarray, np.ndarray]:
    """(start, neighbours) of the whole graph on the driver; refused beyond `limit` bytes (planner.BROADCAST_BYTES).

    The driver holds four times as much while it builds, and each Python worker a copy of its own.
    """
    if 8 * (graph.n + 1) + 16 * graph.m > (planner.BROADCAST_BYTES if limit is None else limit):
        raise ValueError("the graph is too large to send to every executor; take split_hub or block")
    rows = graph.slots.select("v", F.explode("nb").alias("u")).toArrow()
    v, u = rows.column("v").to_numpy(), rows.column("u").to_numpy()
    order = np.lexsort((u, v))
    start = np.zeros(graph.n + 1, dtype=np.int64)
    np.add.at(start, v + 1, 1)
    return np.cumsum(start), u[order]


def _rows(w: Walks, keep: np.ndarray | None = None) -> list[pa.Array]:
    keep = np.arange(len(w.walk)) if keep is None else keep
    at = np.concatenate(([0], np.cumsum(w.size[keep])))
    cells = w.path[keep][np.arange(w.path.shape[1]) < w.size[keep][:, None]]
    return [pa.array(w.walk[keep]), pa.array(w.length[keep].astype(np.int32)), pa.ListArray.from_arrays(pa.array(at, pa.int32()), pa.array(cells))]


def _broadcast(graph: SplitGraph, first: DataFrame, kappa: int, policy: Policy, seed: int, backend: str, counts: bool) -> DataFrame:
    spark = first.sparkSession
    start, nb = csr(graph)
    degree = np.diff(start)
    hub = np.flatnonzero(degree >= graph.hub_degree)
    held = spark.sparkContext.broadcast((start, nb, hub, degree[hub]))
    n = graph.n

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        start, nb, hub, hub_d = held.value
        every = np.arange(n)
        slots = Slots(every, np.zeros(n, np.int64), start, nb)
        hubs = Hubs(hub, hub_d, np.ones(len(hub), np.int64), np.zeros(len(hub), np.int64))
        for batch in batches:
            w = Walks(batch.column(0).to_numpy(), batch.column(1).to_numpy().astype(np.int64), kappa)
            w.put(np.arange(batch.num_rows), batch.column(2).to_numpy())
            advance(w, slots, hubs, policy, seed, backend)
            if counts:
                v, k = np.unique(w.path[w.path >= 0], return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(v), pa.array(k)], ["v", "visits"])
            else:
                yield pa.RecordBatch.from_arrays([*_rows(w), pa.array(w.early)], ["walk", "len", "path", "ended_early"])

    return first.mapInArrow(run, "v bigint, visits bigint" if counts else WALKS)


def _packed(key: tuple[pa.Scalar, ...], table: pa.Table) -> pa.Table:
    table = table.sort_by([("v", "ascending"), ("shard", "ascending")])
    lists = table.column("nb").combine_chunks()
    lists = lists.chunk(0) if isinstance(lists, pa.ChunkedArray) else lists
    sizes = np.diff(lists.offsets.to_numpy())
    cells = [table.column("v").to_numpy(), table.column("shard").to_numpy().astype(np.int64), np.concatenate(([0], np.cumsum(sizes))), lists.flatten().to_numpy()]
    return pa.table({"block": pa.array([key[0].as_py()], pa.int32()), **{k: pa.array([np.ascontiguousarray(x, dtype=np.int64).tobytes()], pa.binary()) for k, x in zip(("v", "shard", "start", "nb"), cells, strict=True)}})


#: Bytes of lists in one block.
BLOCK_BYTES = 64 << 20


def _block(graph: SplitGraph, first: DataFrame, kappa: int, policy: Policy, seed: int, backend: str, blocks: int | None, paths: list[str]) -> Iterator[DataFrame]:
    """Yields the walks that finish in each round. Blocks hold BLOCK_BYTES of lists unless their number is given, and stay where they are stored."""
    blocks = blocks or max(8, -(-16 * graph.m // BLOCK_BYTES))
    spark = first.sparkSession
    if graph.n_hubs > planner.BROADCAST_HUBS:
        raise ValueError("too many hubs for the block engine; raise hub_degree or take split_hub")
    rows = graph.hubs.select("v", "d", "shards", "offset").orderBy("v").toArrow()
    held = spark.sparkContext.broadcast([rows.column(c).to_numpy().astype(np.int64) for c in ("v", "d", "shards", "offset")])
    place = lambda v, s: F.pmod(F.xxhash64(v, s), F.lit(blocks)).cast("int")
    packed = graph.extra.get(("blocks", blocks))
    if packed is None:
        packed = graph.slots.select(place(F.col("v"), F.col("shard").cast("bigint")).alias("block"), "v", "shard", "nb").groupBy("block").applyInArrow(_packed, "block int, v binary, shard binary, start binary, nb binary")
        packed = graph.extra["blocks", blocks] = bucketed(packed, "blocks", ("block",), blocks)

    def state(table: pa.Table) -> Walks:
        w = Walks(table.column("walk").to_numpy(), table.column("len").to_numpy().astype(np.int64), kappa)
        lists = table.column("path").combine_chunks()
        lists = lists.chunk(0) if isinstance(lists, pa.ChunkedArray) else lists
        w.size[:] = np.diff(lists.offsets.to_numpy())
        w.path[np.arange(w.path.shape[1]) < w.size[:, None]] = lists.flatten().to_numpy()
        w.attempt[:] = table.column("attempt").to_numpy()
        w.done[:] = w.size >= w.length
        return w

    def move(key: tuple[pa.Scalar, ...], walks: pa.Table, block: pa.Table) -> pa.Table:
        w = state(walks)
        hubs = Hubs(*held.value)
        if block.num_rows:
            slots = Slots(*(np.frombuffer(block.column(c)[0].as_py(), np.int64) for c in ("v", "shard", "start", "nb")))
            advance(w, slots, hubs, policy, seed, backend)
        left = np.flatnonzero(~w.done)  # a vertex without any slot has no neighbours
        if len(left):
            _, shard, _ = addresses(w, left, hubs, seed, backend)
        shard_out = np.zeros(len(w.walk), np.int64)
        if len(left):
            shard_out[left] = shard
        stuck = np.zeros(len(w.walk), bool)
        if len(left):
            stuck[left] = w.current(left) == np.array(walks.column("cur"))[left]
            stuck[left] &= w.attempt[left] == walks.column("attempt").to_numpy()[left]
            w.early |= stuck
            w.done |= stuck
        cur = w.current(np.arange(len(w.walk)))
        return pa.table(dict(zip(("walk", "len", "path"), _rows(w), strict=True)) | {"cur": pa.array(cur), "shard": pa.array(shard_out), "attempt": pa.array(w.attempt), "done": pa.array(w.done), "early": pa.array(w.early)})

    schema = "walk bigint, len int, path array<bigint>, cur bigint, shard bigint, attempt bigint, done boolean, early boolean"
    hubs = F.broadcast(graph.hubs)
    begin = with_hubs(first.select("walk", "len", F.array("source").alias("path"), F.col("source").alias("cur"), F.lit(0).cast("bigint").alias("attempt")), hubs)
    now = addressed(begin, seed, backend).select("walk", "len", "path", "cur", F.col("shard").cast("bigint").alias("shard"), "attempt", (F.col("len") <= 1).alias("done"), F.lit(False).alias("early"))
    paths.append(new_path(spark, "frontier"))
    now = staged(now, path=paths[-1])
    while True:
        yield now.where("done").select("walk", "len", "path", F.col("early").alias("ended_early"))
        live = now.where("not done").withColumn("block", place(F.col("cur"), F.col("shard")))
        if not live.limit(1).count():
            return
        paths.append(new_path(spark, "frontier"))
        now = staged(live.groupBy("block").cogroup(packed.groupBy("block")).applyInArrow(move, schema), path=paths[-1])


def sample(
    graph: SplitGraph,
    kappa: int,
    samples: int,
    seed: int = 7,
    engine: str = "split_hub",
    policy: Policy = Policy(),
    backend: str = "xxhash64",
    emit: str = "counts",
    length: str = "uniform",
    wave: int = 1_000_000,
    source: int | None = None,
    restart: int = 0,
    pattern: list[str] | None = None,
    weighted: bool = False,
    allow_small_hubs: bool = False,
    blocks: int | None = None,
    spark: SparkSession | None = None,
) -> DataFrame:
    """Random paths from the graph of an engine.

    emit 'counts': (v, visits), vertices without visits left out; 'paths': one row per walk;
    'trace': one row per walk and superstep (branch, draws, shard, path size). Walks run in
    waves of `wave`, which are independent of each other. What a wave gives is added to one
    staged table and its frontiers are deleted, so plan and disk don't grow with the waves.
    `restart`, `pattern` and `weighted` are for the relational engines.
    """
    spark = spark or graph.slots.sparkSession
    policy = policy_of(engine, policy)
    allow_small_hubs = allow_small_hubs or engine == "edge_index"
    width = kappa + (length == "edges")
    _check(graph, width, samples, allow_small_hubs or engine in ("placed_reject", "placed_scan"))
    if emit not in ("counts", "paths", "trace"):
        raise ValueError("emit is 'counts', 'paths' or 'trace'")
    if engine in ("broadcast", "block") and (restart or pattern is not None or weighted or emit == "trace"):
        raise ValueError(f"{engine} draws plain or simple paths only")
    if engine == "broadcast":  # no frontier, so no waves
        out = _broadcast(graph, seeds(spark, graph.n, kappa, 0, samples, seed, backend, length, source), width, policy, seed, backend, emit == "counts")
        return _summed(out) if emit == "counts" else out
    target, total = new_path(spark, f"walk-{emit}"), None
    for start in range(0, max(1, samples), wave):
        first = seeds(spark, graph.n, kappa, start, min(samples, start + wave), seed, backend, length, source)
        paths: list[str] = []
        if engine == "block":
            done = _block(graph, first, width, policy, seed, backend, blocks, paths)
            rows = [_visits(x.select(F.explode("path").alias("v"))) if emit == "counts" else x for x in done]
        else:
            steps = _relational(graph, first, policy, seed, backend, restart, pattern, weighted, allow_small_hubs, paths)
            rows = [_told(step, now, emit) for step, now in enumerate(steps)]
        whole = rows[0]
        for x in rows[1:]:
            whole = whole.unionByName(x)
        total = staged(_summed(whole) if emit == "counts" else whole, path=target)
        discard(spark, paths)
    return _summed(total) if emit == "counts" else total


def _visits(arrivals: DataFrame) -> DataFrame:
    return arrivals.groupBy("v").agg(F.count("*").alias("visits"))


def _summed(visits: DataFrame) -> DataFrame:
    return visits.groupBy("v").agg(F.sum("visits").cast("bigint").alias("visits"))


def _told(step: int, now: DataFrame, emit: str) -> DataFrame:
    """What a superstep adds to the result; visits count on arrival, as every walk that starts ends."""
    if emit == "counts":
        return _visits(now.where("arrived is not null").select(F.col("arrived").alias("v")))
    if emit == "paths":
        return now.where("done").select("walk", "len", "path", F.col("early").alias("ended_early"))
    return now.select(F.lit(step).alias("step"), "walk", "len", F.size("path").alias("size"), "at", "shard", "branch", "used", "done", "early", (F.col("arrived").isNotNull()).alias("accepted"))
