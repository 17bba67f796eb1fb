"""Exact self-join of documents by Jaccard similarity of word-shingle sets.

Index lists by position. The shingles of a set are put in one order for all sets, rare ones
first; linked sets then share one of their first shingles (a prefix as long as the threshold
demands). The prefixes make an index: a list per shingle, cut into blocks by set size, of
entries with their positions. From a position in a set follows how large a partner may still
be, so a set visits the blocks within that reach and skips the others, and an entry too far
back for the overlap that the two sizes need is skipped as well.

Answers from a similar set. In each block the set that shares most lists is the pivot, and the
sets of the block are compared with it first. Those that link take over its component:
nothing in a component is compared with its own members again. What is left are sets of
different components; of these, pairs are dropped whose distances to the same pivot are too
far apart, and the others compared. Links are counted per component, from the differences of
its sets to one base: two sets differ by |d1| + |d2| - 2 |d1 & d2| elements, so pairs of
small differences link without looking and are counted by classes of sizes, and any other
link needs a large overlap of the differences, which prefixes of these find.

The order of shingles comes from a tally of hashed shingles over all sets: a table of bounded
size, so that frequent shingles come late. Any order gives the same result.

Sets are compared by 64-bit hashes of their shingles; equal sets are one node.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark import Broadcast, TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from . import kernels as K
from .components import components
from .shared import BROADCAST_ROWS, observed, slices, small_batches, staged, text_bytes, tidied

U64 = np.uint64
#: From (node, is_a, deals) to (node, deals), stored, and to (node, deals, set) of those with is_a and of those with deals, made from the texts each time that it runs.
SetsOf = Callable[[DataFrame], tuple[DataFrame, DataFrame, DataFrame]]
#: Rows of a list that may meet in one task; longer ones are dealt over several.
LONG_LIST = 500
#: Comparisons with one set that may meet in one task.
COMPARED = 500
#: The tally: shingles per place, and the logarithms of its least and largest number of places.
LOAD, LEAST_BITS, MOST_BITS, PIECE_BITS = 16, 12, 22, 16


def node_of(h: np.ndarray) -> int:
    """Identity of a set: order-free 64-bit sum of its mixed hashes, mixed with its size."""
    return int(K.mix(K.mix(h ^ U64(K.BASE)).sum(dtype=np.uint64, keepdims=True) + U64(len(h)))[0].astype(np.int64))


def _sets(batch: pa.RecordBatch, column: int, k: int):
    """(first row, end row, sets) of the texts of a column, about a megabyte at a time."""
    data, off = text_bytes(batch.column(column))
    for lo, hi in slices(off, 1 << 20):
        yield lo, hi, list(K.sets(K.words(data, off[lo : hi + 1], fold=K.LOWER), k))


def _signer(k: int, id_col: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo, hi, sets in _sets(batch, 1, k):
                nodes = pa.array([node_of(h) if len(h) else None for h in sets], pa.int64())
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(lo, hi - lo), pa.array(list(map(len, sets)), pa.int64()), nodes, batch.column(2).slice(lo, hi - lo)], [id_col, "n_shingles", "node", "print"])

    return tidied(run)


def _tallier(k: int, bits: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = np.zeros(1 << bits, dtype=np.uint32)
        for batch in batches:
            for _, _, sets in _sets(batch, 0, k):
                np.add.at(counts, (np.concatenate(sets) >> U64(64 - bits)).astype(np.int64), 1)
        pieces = [(i, zstandard.compress(x.tobytes(), 1)) for i, x in enumerate(counts.reshape(-1, 1 << min(bits, PIECE_BITS))) if x.any()]
        side = TaskContext.get().partitionId() // 256
        yield pa.RecordBatch.from_arrays([pa.array([i for i, _ in pieces], pa.int32()), pa.array([side] * len(pieces), pa.int32()), pa.array([x for _, x in pieces], pa.binary())], ["piece", "side", "counts"])

    return tidied(run)


def _added(key: tuple[pa.Scalar, ...], table: pa.Table) -> pa.Table:
    total = sum(np.frombuffer(zstandard.decompress(x.as_py()), np.uint32).astype(np.uint64) for x in table.column("counts"))
    small = np.minimum(total, (1 << 32) - 1).astype(np.uint32)
    return pa.table({"piece": pa.array([key[0].as_py()], pa.int32()), "side": pa.array([0], pa.int32()), "counts": pa.array([zstandard.compress(small.tobytes(), 1)], pa.binary())})


def _ranks(texts: DataFrame, k: int, shingles: int) -> tuple[np.ndarray, int]:
    """(rank per place of the tally, the rank from which a list may be long); MOST_BITS bound its size."""
    bits = min(MOST_BITS, max(LEAST_BITS, math.ceil(math.log2(max(1, shingles / LOAD)))))
    parts = texts.mapInArrow(_tallier(k, bits), "piece int, side int, counts binary")
    for keys in (["piece", "side"], ["piece"]):  # a piece of many tasks is added up in two steps
        parts = parts.groupBy(*keys).applyInArrow(_added, "piece int, side int, counts binary")
    counts = np.zeros(1 << bits, dtype=np.uint32)
    pieces = counts.reshape(-1, 1 << min(bits, PIECE_BITS))
    with small_batches(texts.sparkSession):
        found = parts.collect()
    for row in found:
        pieces[row["piece"]] = np.frombuffer(zstandard.decompress(row["counts"]), np.uint32)
    rank = lambda x: np.round(2000 * np.log2(1.0 + x)).astype(np.uint16)
    usual = counts.mean()
    return rank(counts), int(rank(usual + max(LONG_LIST, 6 * math.sqrt(usual))))


def _prefixer(k: int, num: int, den: int, ranks: Broadcast, long: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rank = ranks.value
        shift = U64(65 - len(rank).bit_length())
        for batch in batches:
            for _, _, sets in _sets(batch, 0, k):
                sets = [h for h in sets if len(h)]
                first, short = [], []
                for h in sets:
                    r = rank[(h >> shift).astype(np.int64)]
                    p = len(h) - -(-num * len(h) // den) + 1
                    head = np.flatnonzero(r <= np.partition(r, p - 1)[p - 1])
                    head = head[np.argsort(r[head], kind="stable")][:p]  # ties by the hash
                    first.append(h[head].view(np.int64))
                    short.append(int(np.searchsorted(r[head], long)))
                at = np.cumsum([0, *map(len, first)])
                flat = np.concatenate(first) if first else np.zeros(0, np.int64)
                columns = [pa.array([node_of(h) for h in sets], pa.int64()), pa.array(list(map(len, sets)), pa.int64()), pa.array(short, pa.int32()), pa.LargeListArray.from_arrays(at, flat).cast(pa.list_(pa.int64()))]
                yield pa.RecordBatch.from_arrays(columns, ["node", "n", "short", "prefix"])

    return tidied(run)


def _set_maker(k: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo, hi, sets in _sets(batch, 2, k):
                at = np.cumsum([0, *map(len, sets)])
                held = pa.LargeListArray.from_arrays(at, np.concatenate(sets).view(np.int64)).cast(pa.list_(pa.int64()))
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(lo, hi - lo), batch.column(1).slice(lo, hi - lo), held], ["node", "deals", "set"])

    return tidied(run)


class Threshold:
    """SQL of what a similarity of num / den demands of sets of n_a and n_b elements."""

    def __init__(self, num: int, den: int):
        if not 0 < num <= den:
            raise ValueError("the threshold must lie in (0, 1]")
        self.num, self.den = num, den
        self.overlap = f"cast(ceil({num} * (n_a + n_b) / {num + den}) as bigint)"
        self.differ = f"(n_a + n_b - 2 * {self.overlap})"
        self.sizes = f"least(n_a, n_b) * {den} >= greatest(n_a, n_b) * {num}"

    def block(self, n: str) -> Column:
        """The block of a list for sets of n elements; linked sets lie in the same or in neighbouring ones."""
        return F.floor(F.log(F.expr(f"double({n})")) / math.log(self.den / self.num)) if self.num < self.den else F.expr(f"bigint({n})")


def _lists(prefixes: DataFrame, t: Threshold) -> DataFrame:
    """(token, node, n, at) of entries whose list has another one of a size that may link; those of long lists are kept unseen, so that none meets in one task."""
    entries = prefixes.select("node", "n", "short", F.posexplode("prefix").alias("at", "token"))
    deal = F.when(F.col("at") < F.col("short"), 0).otherwise(1 + F.pmod("node", F.lit(1 << 20)))
    entries = entries.select("token", "node", (F.col("n") * (1 << 31) + F.col("at")).alias("spot"), deal.alias("deal"))
    by_size = Window.partitionBy("token", "deal").orderBy("spot")
    size = lambda spot: F.shiftright(spot, 31)
    near = entries.withColumn("less", size(F.lag("spot").over(by_size))).withColumn("more", size(F.lead("spot").over(by_size))).withColumn("n", size(F.col("spot")))
    fits = f"deal > 0 or less * {t.den} >= n * {t.num} or n * {t.den} >= more * {t.num}"  # the sizes next to it are the nearest ones
    return near.where(fits).select("token", "node", "n", F.col("spot").bitwiseAND(F.lit((1 << 31) - 1)).cast("int").alias("at"))


def _measured(df: DataFrame, name: str, **measures: Column) -> tuple[DataFrame, dict[str, object]]:
    """A staged table and aggregates of its rows."""
    df, seen = observed(df, **measures)
    return staged(df, name), seen.get


def _sent(df: DataFrame, rows: int) -> DataFrame:
    """A staged table of a few numbers per row, sent to all tasks while its rows are few enough."""
    return F.broadcast(df) if rows <= BROADCAST_ROWS else df


def _beside(pairs: DataFrame, rows: int, sets_of: SetsOf) -> DataFrame:
    """The staged pairs (a, b, ...), so many rows, with both sets; those of a much compared b are dealt over several tasks. Of the sets only those of the pairs move, straight from the texts: to store them takes more disk than to make those of both sides."""
    ends = pairs.select(F.explode(F.array(*[F.struct(F.col(c).alias("node"), F.lit(c == "b").alias("is_b")) for c in "ab"])).alias("end")).groupBy("end.node")
    ends, own, held = sets_of(ends.agg(F.bool_or(~F.col("end.is_b")).alias("is_a"), F.ceil(F.count_if("end.is_b") / COMPARED).alias("deals")))
    dealt = held.select(F.col("node").alias("b"), F.col("set").alias("set_b"), F.explode(F.sequence(F.lit(0).cast("bigint"), F.col("deals") - 1)).alias("deal"))
    often = _sent(ends.where("deals > 0").select(F.col("node").alias("b"), "deals"), rows)
    placed = _sent(pairs.join(often, "b").withColumn("deal", F.pmod("a", "deals")).drop("deals"), rows)
    return own.select(F.col("node").alias("a"), F.col("set").alias("set_a")).join(placed, "a").join(dealt, ["b", "deal"]).drop("deal")


def _compared(pairs: DataFrame, rows: int, sets_of: SetsOf, t: Threshold) -> DataFrame:
    """(a, b, far, linked): elements that are in one of the two sets alone, and whether the sets link."""
    common = F.size(F.array_intersect("set_a", "set_b"))
    both = _beside(pairs, rows, sets_of).select("a", "b", F.size("set_a").cast("bigint").alias("n_a"), F.size("set_b").cast("bigint").alias("n_b"), common.cast("bigint").alias("common"))
    return both.select("a", "b", F.expr("n_a + n_b - 2 * common").alias("far"), F.expr(f"common * {t.den} >= {t.num} * (n_a + n_b - common)").alias("linked"))


def _labelled(lists: DataFrame, labels: DataFrame | None) -> DataFrame:
    """The lists with the component that each set is known to be in, those of one component only left out."""
    if labels is None:
        return lists.withColumn("label", F.col("node")).withColumn("alone", F.lit(True))
    named = lists.join(labels.withColumnRenamed("component", "label"), "node", "left").withColumn("alone", F.col("label").isNull()).withColumn("label", F.coalesce("label", "node"))
    named = staged(named, "join-labelled")
    open_ = named.groupBy("token").agg(F.min("label").alias("least"), F.max("label").alias("most")).where("least <> most").select("token")
    return named.join(open_, "token", "left_semi")


def _fits(t: Threshold) -> str:
    return f"label_a <> label_b and {t.sizes} and n_a - at_a >= {t.overlap} and n_b - at_b >= {t.overlap}"


def _side(df: DataFrame, name: str, *columns: str) -> list[Column]:
    return [F.col(c).alias(f"{c}_{name}") for c in columns]


def _tries(lists: DataFrame, shared: DataFrame, t: Threshold) -> DataFrame:
    """Pairs (a, b) of a set and a pivot of its blocks: of sets in no component yet, else of all, the one in most lists."""
    placed = lists.join(shared, "node").withColumn("block", t.block("n"))
    pivots = placed.groupBy("token", "block").agg(F.max(F.struct("alone", "shared", "node", "n", "at", "label")).alias("p")).select("token", "block", *[F.col(f"p.{c}").alias(f"{c}_b") for c in ("node", "n", "at", "label")])
    near = placed.select("token", F.explode(F.array(F.col("block"), F.col("block") - 1)).alias("block"), *_side(placed, "a", "node", "n", "at", "label"))
    return near.join(pivots, ["token", "block"]).where(_fits(t)).select(F.col("node_a").alias("a"), F.col("node_b").alias("b")).distinct()


def _rest(lists: DataFrame, seen: DataFrame, t: Threshold) -> DataFrame:
    """Pairs (a, b) of different components that positions and distances to a common pivot let link; b is no larger than a."""
    known = lists.join(seen, "node", "left").withColumn("base", F.coalesce("base", "node")).withColumn("far", F.coalesce("far", F.lit(0)))
    columns = ("node", "n", "at", "label", "base", "far")
    ahead = f"n - ceil(2 * {t.num} * n / {t.num + t.den}) + 1"  # a smaller set need not be listed further
    index = known.where(f"at < {ahead}").select("token", t.block("n").alias("block"), *_side(known, "b", *columns))
    reach = f"least(n, (n - at) * {t.num + t.den} / {t.num} - n)"
    probe = known.withColumns({"low": t.block(f"greatest(1, ceil({t.num} * n / {t.den}))"), "high": t.block(f"greatest(1, {reach})")}).where("low <= high")
    probe = probe.select("token", F.explode(F.sequence("low", "high")).alias("block"), *_side(known, "a", *columns))
    fits = f"(n_b < n_a or n_b = n_a and node_b < node_a) and {_fits(t)} and (base_a <> base_b or abs(far_a - far_b) <= {t.differ})"
    return probe.join(index, ["token", "block"]).where(fits).select(F.col("node_a").alias("a"), F.col("node_b").alias("b")).distinct()


def _untried(pairs: DataFrame, done: DataFrame) -> DataFrame:
    return pairs.join(done.select("a", "b").union(done.select("b", "a")), ["a", "b"], "left_anti")


def _linked(lists: DataFrame, sets_of: SetsOf, t: Threshold, rounds: int = 2) -> tuple[DataFrame, DataFrame]:
    """(links, (node, shared)): links (a, b) that connect what all links do, and in how many lists a set is."""
    shared = staged(lists.groupBy("node").agg(F.count("*").alias("shared")), "join-shared")
    labelled, done, seen = _labelled(lists, None), None, None
    for _ in range(rounds):  # sets in no component yet meet a pivot of their own
        pairs = _tries(labelled, shared, t)
        pairs, of_pairs = _measured(pairs if done is None else _untried(pairs, done), "join-tries", rows=F.count("*"))
        found, of = _measured(_compared(pairs, of_pairs["rows"], sets_of, t), "join-tried", linked=F.count_if("linked"))
        if seen is None:  # the pivot of most lists that a set was compared with
            bases = found.join(shared.select(F.col("node").alias("b"), "shared"), "b").groupBy(F.col("a").alias("node")).agg(F.max(F.struct("shared", "b", "far")).alias("p"))
            seen = staged(bases.select("node", F.col("p.b").alias("base"), F.col("p.far").alias("far")), "join-bases")
        done = found if done is None else done.union(found)
        if not of["linked"]:
            break
        labelled = _labelled(lists, components(done.where("linked").select("a", "b"), "join-labels"))
    left, of_left = _measured(_untried(_rest(labelled, seen, t), done), "join-rest", rows=F.count("*"))
    last = staged(_compared(left, of_left["rows"], sets_of, t), "join-tried")
    return done.union(last).where("linked").select("a", "b"), shared


def _differences(families: DataFrame, sets_of: SetsOf, t: Threshold) -> DataFrame:
    """Per set of a family: its size, its number of texts, and its difference to the base."""
    pairs, of = _measured(families.select(F.col("node").alias("a"), F.col("base").alias("b"), "family", "texts"), "join-families", rows=F.count("*"))
    both = _beside(pairs, of["rows"], sets_of).withColumn("diff", F.concat(F.array_except("set_a", "set_b"), F.array_except("set_b", "set_a")))
    most = f"cast(floor((n + floor(n * {t.den} / {t.num})) * {t.den - t.num} / {t.den + t.num}) as bigint)"  # to any set that it links with
    sized = both.select(F.col("a").alias("node"), "family", "texts", F.size("set_a").cast("bigint").alias("n"), F.size("diff").cast("bigint").alias("far"), "diff")
    return sized.withColumn("most", F.expr(most))


def _overlaps(found: DataFrame, t: Threshold) -> DataFrame:
    """Linked pairs (a, b) whose differences are too long to tell by their sizes alone: they overlap."""
    allowed = t.differ
    extent = found.groupBy("family").agg(F.max("far").alias("longest"), F.min("n").alias("n_b")).withColumnRenamed("family", "extent_family")
    # a partner's difference is at most `longest`, and at most far + most
    open_ = found.withColumn("n_a", F.col("n")).join(extent, F.col("family") == F.col("extent_family"))
    least = f"{allowed} - 2"  # sums of other sizes allow two less at most than smaller ones
    open_ = open_.where(f"far > 0 and far + least(longest, far + most) > {least}").select(*found.columns)

    tokens = open_.select("node", "family", "n", "far", "most", F.explode("diff").alias("token"))
    common = tokens.groupBy("family", "token").agg(F.count("*").alias("holders"))
    ranked = tokens.join(common.where("holders > 1"), ["family", "token"], "left").withColumn("holders", F.coalesce("holders", F.lit(1)))
    ranked = ranked.withColumn("rank", F.row_number().over(Window.partitionBy("node").orderBy("holders", "token")))
    ranked = staged(ranked.where("rank <= most + 1 and holders > 1"), "join-prefixes")
    large = ranked.select("family", "token", *[F.col(c).alias(f"{c}_a") for c in ("node", "n", "far", "most", "rank")])
    less = ranked.where("rank <= floor(most / 2) + 1").select("family", "token", *[F.col(c).alias(f"{c}_b") for c in ("node", "n", "far", "most", "rank")])
    overlap = f"ceil((far_a + far_b - {allowed}) / 2)"  # so many elements at least, thus a common one with as many from it on in both
    fits = F.expr(
        "(far_a > far_b or far_a = far_b and node_a > node_b) and far_a - far_b <= least(most_a, most_b)"
        f" and {t.sizes} and far_a + far_b > {allowed}"
        f" and rank_a <= far_a - {overlap} + 1 and rank_b <= far_b - {overlap} + 1"
    )
    named = large.join(less, ["family", "token"]).where(fits).select("node_a", "n_a", "far_a", "node_b", "n_b", "far_b").distinct()
    held = open_.select("node", "diff")
    tried = named.join(held.select(F.col("node").alias("node_a"), F.col("diff").alias("diff_a")), "node_a").join(held.select(F.col("node").alias("node_b"), F.col("diff").alias("diff_b")), "node_b")
    return tried.where(f"far_a + far_b - 2 * size(array_intersect(diff_a, diff_b)) <= {allowed}").select(F.col("node_a").alias("a"), F.col("node_b").alias("b"))


def _degrees(found: DataFrame, overlaps: DataFrame, t: Threshold) -> DataFrame:
    """(node, linked): how many different texts the sets linked with each set have, over all its links.

    Links that the sizes of differences tell are counted by classes of (n, far); the others are pairs.
    """
    allowed = t.differ
    own = found.where("far <= most").select("node", "family", "n", "far", "texts")
    classes = own.groupBy("family", "n", "far").agg(F.sum("texts").alias("texts"))
    bars = classes.groupBy("family", F.col("n").alias("n_b")).agg(F.collect_list(F.struct("far", "texts")).alias("bars"))
    met = classes.select("family", F.col("n").alias("n_a"), "far").join(bars, "family").where(t.sizes)
    met = met.withColumn("room", F.expr(f"{allowed} - far"))
    told = met.select("family", F.col("n_a").alias("n"), "far", F.expr("aggregate(bars, 0L, (sum, x) -> sum + if(x.far <= room, x.texts, 0L))").alias("told"))
    told = told.groupBy("family", "n", "far").agg(F.sum("told").alias("told"))
    itself = F.expr(f"if(2 * far <= 2 * n - 2 * ceil({2 * t.num} * n / {t.num + t.den}), texts, 0L)")
    sure = own.join(told, ["family", "n", "far"]).select("node", (F.col("told") - itself).alias("linked"))
    pairs = overlaps.union(overlaps.select("b", "a")).toDF("node", "other").join(found.select(F.col("node").alias("other"), "texts"), "other").select("node", F.col("texts").alias("linked"))
    return sure.union(pairs).groupBy("node").agg(F.sum("linked").alias("linked"))


def similar_documents(docs: DataFrame, k: int = 3, num: int = 90, den: int = 100, id_col: str = "doc_id", text_col: str = "text", by_text: bool = False, count_links: bool = True) -> DataFrame:
    """One row per document: id, n_shingles, component_id (smallest id reachable by links), n_links.

    Two documents link when den * |A & B| >= num * |A | B| for their sets of distinct
    k-word shingles (A-Z in lower case). n_links counts all links to different texts; copies
    of one text count once, and a document has no link to its own; without `count_links` the
    column is left out, and links inside a component need not be looked at.
    Null and empty texts: n_shingles 0, own id, no links. Texts shorter than k words: one
    shingle, the whole sequence. Repeated rows are kept. A row without an id links as others
    do, by its text: its component_id is the smallest id of the others, null if none has one.
    Rows of one id are judged each by its own text. An empty table gives no rows; other
    columns are ignored. Ids must be integers and are compared as such.

    by_text adds `print` (xxhash64 of the text) and `component` (the same for all linked sets, null
    without shingles), which tell rows of one id apart.
    """
    t = Threshold(num, den)
    named = docs.select(F.col(id_col).cast("bigint").alias(id_col), F.col(text_col).cast("string").alias("text")).withColumn("print", F.xxhash64("text"))
    signed = named.mapInArrow(_signer(k, id_col), f"{id_col} bigint, n_shingles bigint, node bigint, print bigint")
    members, of_members = _measured(signed, "join-members", shingles=F.sum("n_shingles"))
    texts_of = members.where("node is not null").groupBy("node", "print").agg(F.min(id_col).alias("rep"))
    first = F.min(F.struct(F.col("rep").isNull(), "rep", "print"))
    nodes, of_nodes = _measured(texts_of.groupBy("node").agg(first.alias("first"), F.count("*").alias("texts")).select("node", "first.rep", "first.print", "texts"), "join-nodes", rows=F.count("*"))

    def rows_of(reps: DataFrame, rows: int, how: str) -> DataFrame:
        ends = reps.withColumnRenamed("print", "rep_print")
        return named.join(_sent(ends, rows), named["print"].eqNullSafe(F.col("rep_print")) & named[id_col].eqNullSafe(F.col("rep")), how)

    texts = rows_of(nodes.select("rep", "print"), of_nodes["rows"], "left_semi").select("text")
    ranks, long = _ranks(texts, k, of_members["shingles"] or 0)
    held = docs.sparkSession.sparkContext.broadcast(ranks)
    prefixes = texts.mapInArrow(_prefixer(k, num, den, held, long), "node bigint, n bigint, short int, prefix array<bigint>")
    lists = staged(_lists(prefixes, t), "join-lists")

    repeats = members.groupBy(id_col, "print").count().where("count > 1").limit(1).count() > 0  # rows that repeat in id and text

    def sets_of(wanted: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame]:
        sides = ("is_a", "deals > 0")
        ends, of = _measured(wanted.join(nodes.select("node", "rep", "print"), "node"), "join-ends", **{side: F.count_if(F.expr(side)) for side in sides})
        found = [rows_of(ends.where(side), of[side], "inner").select("node", "deals", "text").mapInArrow(_set_maker(k), "node bigint, deals bigint, set array<bigint>") for side in sides]
        return ends.select("node", "deals"), *[x.groupBy("node", "deals").agg(F.first("set").alias("set")) if repeats else x for x in found]

    links, shared = _linked(lists, sets_of, t)
    final = staged(components(links, "join-components"), "join-components")

    group = nodes.join(final, "node", "left").withColumn("component", F.coalesce("component", "node"))
    smallest = group.groupBy("component").agg(F.min("rep").alias("component_id"))
    where = group.join(smallest, "component")
    if count_links:
        base = final.join(shared, "node").groupBy("component").agg(F.max_by("node", F.struct("shared", "node")).alias("base"))
        families = final.join(base, "component").join(nodes.select("node", "texts"), "node").withColumnRenamed("component", "family")
        found = staged(_differences(families, sets_of, t), "join-differences")
        overlaps = staged(_overlaps(found, t), "join-overlaps")
        degree = _degrees(found, overlaps, t)
        where = where.join(degree, "node", "left").withColumn("n_links", F.coalesce("linked", F.lit(0)) + F.col("texts") - 1)
    more = [*([F.coalesce("n_links", F.lit(0)).alias("n_links")] if count_links else []), *(["print", "component"] if by_text else [])]
    return members.join(where.drop("print"), "node", "left").select(id_col, "n_shingles", F.coalesce("component_id", id_col).alias("component_id"), *more)
