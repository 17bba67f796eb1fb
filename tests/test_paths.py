"""The path engine on toy graphs and the given tables: worked examples, exact values, invariants."""

from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from pathrank import queries
from pathrank.functions import draws as D
from pathrank.functions import surface
from pathrank.functions.paths import is_simple, locate, path_edges
from pathrank.operators import accuracy, estimate, exact, graphs, ids, metrics, placement, sampler
from pathrank.plans import planner
from pathrank.plans.planner import Policy
from pathrank.sources import rmat
from pathrank.sources import tables as sources
from pathrank.streaming import edge_stream

SF = "/root/testdata/sf0.001"
TOYS = {
    "path": [(0, 1), (1, 2), (2, 3)],
    "star": [(0, i) for i in range(1, 12)],
    "clique": [(i, j) for i in range(5) for j in range(i)],
}


def graph(spark, name):
    edges = spark.createDataFrame(TOYS[name], "src bigint, dst bigint")
    return placement.canonical(edges), max(max(e) for e in TOYS[name]) + 1


def neighbours(edges):
    out = {}
    for a, b in edges:
        out.setdefault(a, set()).add(b)
        out.setdefault(b, set()).add(a)
    return out


def exact_by_hand(edges, kappa, count_source=True):
    near, total = neighbours(edges), Counter()

    def go(path, p):
        if len(path) > 1 or count_source:
            total[path[-1]] += p * (kappa - len(path) + 1) / kappa
        left = sorted(near[path[-1]] - set(path))
        if len(path) < kappa:
            for u in left:
                go([*path, u], p / len(left))

    for v in near:
        go([v], 1.0)
    return {v: total[v] for v in near}


def test_worked_index_example(spark):
    shard, local = locate(F.col("id"), 4)
    rows = spark.range(12).select("id", shard.alias("s"), local.alias("l")).collect()
    assert (rows[5]["s"], rows[5]["l"]) == (1, 1)
    assert [(r["s"], r["l"]) for r in rows] == [(i % 4, i // 4) for i in range(12)]


def test_plan_reproduces_the_printed_table():
    for _, n, m, millions, k in queries.PRINTED:
        drawn = planner.samples(n, k, 0.2) / 1e6
        assert abs(drawn - millions) <= max(0.6, 0.05 * millions)
    assert [planner.kappa(n, m) for _, n, m, _, _ in queries.PRINTED] == [18, 17, 20, 21, 21, 21]
    assert [planner.kappa(n, m, "directed") for _, n, m, _, _ in queries.PRINTED] == [19, 18, 21, 22, 22, 22]
    assert planner.error_bound(100, 0.0) == (10.0, 0.9999)
    assert planner.samples(1000, 5, -0.5) > planner.samples(1000, 5, 0.0) > planner.samples(1000, 5, 0.5)
    for bad in (-0.6, 0.51):
        with pytest.raises(ValueError, match="alpha"):
            planner.samples(10, 2, bad)
    assert planner.engine(1000, 10_000, 50) == "broadcast"
    assert planner.engine(10**9, 10**10, 10**6) == "split_hub"
    assert planner.engine(10**9, 10**10, 5000) == "placed_reject"
    assert planner.always_rejects(19, 2, 10) and not planner.always_rejects(18, 2, 10)


def test_draws_agree_between_spark_and_numpy(spark):
    walk = np.arange(50, dtype=np.int64)
    for backend in ("md5", "xxhash64"):
        for tag in (D.LENGTH, D.SOURCE, 3):
            column = D.draw(backend, 7, F.col("id"), tag if isinstance(tag, str) else F.lit(tag), 2)
            got = [r[0] for r in spark.range(50).select("id", column).orderBy("id").select(column).collect()]
            assert got == D.draws(backend, 7, walk, tag, np.full(50, 2)).tolist()


@pytest.mark.parametrize(("shards", "offset"), [(1, "none"), (4, "none"), (4, "rotating"), ("adaptive", "rotating")])
def test_shards_cover_each_list_once(spark, shards, offset):
    edges, n = graph(spark, "star")
    held = placement.split(edges, n, 5, shards, offset, cap=3)
    rows = held.slots.collect()
    assert sorted(u for r in rows if r["v"] == 0 for u in r["nb"]) == list(range(1, 12))
    hub = held.hubs.first()
    assert hub["v"] == 0 and hub["d"] == 11 and hub["shards"] == (4 if shards == "adaptive" else shards)
    sizes = [len(r["nb"]) for r in rows if r["v"] == 0]
    assert max(sizes) - min(sizes) <= 1
    for r in rows:
        if r["v"] == 0:
            assert all((i + hub["offset"]) % hub["shards"] == r["shard"] and r["nb"][i // hub["shards"]] == i + 1 for i in range(11) if i + 1 in r["nb"])


@pytest.mark.parametrize("engine", sampler.ENGINES)
def test_paths_are_simple_and_end_where_they_must(spark, engine):
    edges, n = graph(spark, "star")
    near = neighbours(TOYS["star"])
    held = sampler.build(engine, edges, n, 5, 3)
    rows = sampler.sample(held, 4, 60, 3, engine, emit="paths", allow_small_hubs=True, blocks=3).collect()
    assert len(rows) == 60
    for r in rows:
        p = r["path"]
        assert len(set(p)) == len(p) <= r["len"]
        assert all(b in near[a] for a, b in zip(p, p[1:], strict=False))
        assert (len(p) < r["len"]) == r["ended_early"]
        if r["ended_early"]:
            assert not near[p[-1]] - set(p)
    counts = {r["v"]: r["visits"] for r in sampler.sample(held, 4, 60, 3, engine, allow_small_hubs=True, blocks=3).collect()}
    assert counts == dict(Counter(v for r in rows for v in r["path"]))


def test_storage_and_engines_do_not_change_the_walks(spark):
    g = queries._graph(spark, SF, "user_type")
    seen = []
    for engine, shards, offset in (("split_hub", 1, "none"), ("split_hub", 5, "rotating"), ("placed_reject", 1, "none"), ("broadcast", 4, "none"), ("block", 4, "rotating")):
        held = sampler.build("split_hub" if engine in ("broadcast", "block") else engine, g.edges, g.n, 8, shards, offset)
        rows = sampler.sample(held, 4, 150, 5, engine, emit="paths", wave=100).collect()
        seen.append({r["walk"]: tuple(r["path"]) for r in rows})
    held = placement.split(g.edges, g.n, 8, "adaptive", "rotating", cap=3, hub_lookup="inline")
    seen.append({r["walk"]: tuple(r["path"]) for r in sampler.sample(held, 4, 150, 5, emit="paths").collect()})
    assert all(x == seen[0] for x in seen) and len(seen[0]) == 150


@pytest.mark.parametrize("name", TOYS)
def test_exact_centrality(spark, name):
    edges, _ = graph(spark, name)
    for kappa, source in ((1, True), (3, True), (4, False)):
        got = {r["v"]: r["centrality"] for r in exact.kpath(edges, kappa, source).collect()}
        want = exact_by_hand(TOYS[name], kappa, source)
        assert got == pytest.approx(want)
    if name == "clique":
        assert len({round(x, 9) for x in got.values()}) == 1
    longer = {r["v"]: r["centrality"] for r in exact.kpath(edges, 2, length_unit="edges").collect()}
    assert sum(longer.values()) > sum(exact_by_hand(TOYS[name], 2).values())


def test_last_step_of_exact_centrality_is_not_written_out(spark, monkeypatch):
    """Every path of three vertices between 2,000 vertices and five more would be ten million rows; the results are known."""
    rows, kept = [], exact.staged
    monkeypatch.setattr(exact, "staged", lambda *a, **b: (rows.append((out := kept(*a, **b)).count()), out)[1])
    sides = spark.range(5, 2_005).crossJoin(spark.range(5).withColumnRenamed("id", "src")).select("src", F.col("id").alias("dst"))
    got = {r["v"]: r["centrality"] for r in exact.kpath(sides, 3).collect()}
    assert max(rows) <= 20_000
    few = 1 + 2 / 3 * 2_000 / 5 + 1 / 3  # in the first, second and third place
    many = 1 + 2 / 3 * 5 / 2_000 + 1 / 3
    assert [got[v] for v in (0, 4, 5, 2_004)] == pytest.approx([few, few, many, many])
    draw = np.random.default_rng(3)
    edges = sorted({(int(a), int(b)) for a, b in draw.integers(0, 25, (40, 2)) if a < b})
    for kappa, source in ((2, True), (4, False), (5, True)):
        found = {r["v"]: r["centrality"] for r in exact.kpath(spark.createDataFrame(edges, "src bigint, dst bigint"), kappa, source).collect()}
        assert found == pytest.approx(exact_by_hand(edges, kappa, source))


def test_betweenness_by_hand(spark):
    edges, _ = graph(spark, "path")
    assert {r["v"]: r["betweenness"] for r in exact.betweenness(edges).collect()} == {0: 0, 1: 2, 2: 2, 3: 0}
    edges, _ = graph(spark, "star")
    assert {r["v"]: r["betweenness"] for r in exact.betweenness(edges, normalized=True).collect()}[0] == pytest.approx(1.0)
    some = {r["v"]: r["betweenness"] for r in exact.betweenness(edges, sources=4).collect()}
    assert some[0] > 0 and some[5] == 0


def betweenness_by_hand(edges):
    near, between = neighbours(edges), Counter(dict.fromkeys(neighbours(edges), 0.0))
    for s in near:
        level, paths, order = {s: 0}, Counter({s: 1}), [s]
        for v in order:
            for u in near[v]:
                if u not in level:
                    level[u] = level[v] + 1
                    order.append(u)
                paths[u] += paths[v] * (level[u] == level[v] + 1)
        gain = Counter()
        for v in reversed(order):
            for u in near[v]:
                gain[v] += (level[u] == level[v] + 1) * paths[v] / paths[u] * (1 + gain[u])
            between[v] += (v != s) * gain[v] / 2
    return dict(between)


@pytest.mark.parametrize("core_bytes", [1 << 20, 0])
def test_betweenness_of_folded_and_merged_graphs(spark, monkeypatch, core_bytes):
    """Trees, vertices of the same neighbours, and parts of their own, worked on in memory or by joins."""
    monkeypatch.setattr(exact, "CORE_BYTES", core_bytes)
    draw = np.random.default_rng(5)
    loose = {(int(a), int(b)) for a, b in draw.integers(0, 40, (45, 2)) if a < b}
    alike = {(100 + a, 110 + b) for a in range(3) for b in range(4)} | {(110, 120), (110, 121), (121, 122), (113, 123), (100, 130), (130, 131)}
    ring = {(200 + i, 200 + (i + 1) % 7) for i in range(7)} | {(200, 210), (210, 211), (203, 212)}
    edges = [*loose, *alike, *ring, (300, 301), *((400, 401 + i) for i in range(5))]
    got = exact.betweenness(placement.canonical(spark.createDataFrame(edges, "src bigint, dst bigint"))).collect()
    assert len(got) == len(neighbours(edges))
    assert {r["v"]: r["betweenness"] for r in got} == pytest.approx(betweenness_by_hand(edges))


def test_betweenness_of_many_vertices_makes_no_pairs_of_them(spark):
    """Stars in a row, and all vertices of one side joined to all of another: results are known, pairs would be 4 * 10^8."""
    leaf = spark.range(3, 20_003).select(F.pmod("id", F.lit(2)).alias("src"), F.col("id").alias("dst"))
    trees = leaf.union(spark.sql("select 0L, 2L union all select 1L, 2L"))
    got = {r["v"]: r["betweenness"] for r in exact.betweenness(trees).where("v < 3 or betweenness > 0").collect()}
    half = 10_000
    assert got == {2: (half + 1) ** 2, 0: half * (half - 1) / 2 + half * (half + 2), 1: half * (half - 1) / 2 + half * (half + 2)}
    sides = spark.range(3, 20_003).crossJoin(spark.range(3).withColumnRenamed("id", "src")).select("src", F.col("id").alias("dst"))
    got = exact.betweenness(sides).groupBy((F.col("v") < 3).alias("few")).agg(F.min("betweenness").alias("least"), F.max("betweenness").alias("most")).collect()
    assert {r["few"]: (r["least"], r["most"]) for r in got} == {True: pytest.approx((20_000 * 19_999 / 6,) * 2), False: pytest.approx((3 / 20_000,) * 2)}


def test_estimates_approach_exact_values(spark):
    g = queries._graph(spark, SF, "geo_small")
    held = sampler.build("split_hub", g.edges, g.n, 64)
    truth = exact.kpath(g.edges, 4)
    found = estimate.kpath(held, 4, 40_000, seed=3, engine="broadcast")
    row = accuracy.errors(found, truth, g.n).first()
    assert row["within"] == 1.0 and row["max_error"] < 0.5 < row["bound"]
    assert accuracy.rank_correlation(found, "estimate", truth, "centrality").first()[0] > 0.8  # many exact values are equal
    scaled = {s: estimate.kpath(held, 4, 2000, engine="broadcast", scale=s).agg(F.sum("estimate")).first()[0] for s in estimate.SCALES}
    assert scaled["probability"] == pytest.approx(scaled["count"] * g.n / 2000) and scaled["length_sum"] == pytest.approx(4 * scaled["probability"])
    without = estimate.kpath(held, 4, 2000, engine="broadcast", count_source=False, scale="count").agg(F.sum("estimate")).first()[0]
    assert without == scaled["count"] - 2000
    fewer = estimate.kpath(held, 4, 2000, engine="broadcast", length_unit="edges", scale="count").agg(F.sum("estimate")).first()[0]
    assert fewer > scaled["count"]


def test_planned_estimates_hold_the_error_bound(spark):
    g = graphs.load(spark, SF, "geo")
    kappa = planner.kappa(g.n, g.m)
    samples = planner.samples(g.n, kappa)
    want = exact_by_hand([(r["src"], r["dst"]) for r in g.edges.collect()], kappa)
    got = {r["v"]: r for r in queries.QUERIES["kpath_planned_geo"](spark, SF).collect()}
    assert len(got) == g.n and samples > queries.SAMPLES
    assert all(r["estimate"] == pytest.approx(r["visits"] * g.n / samples) for r in got.values())
    assert max(abs(got[v]["estimate"] - c) for v, c in want.items()) <= planner.error_bound(g.n)[0]
    assert sum(r["visits"] for r in got.values()) == pytest.approx(samples * sum(want.values()) / g.n, rel=0.02)
    first = [r["v"] for r in queries.QUERIES["top_planned_geo"](spark, SF).collect()]
    assert first == sorted(got, key=lambda v: (-got[v]["visits"], v))[:10]
    edges = queries.QUERIES["edge_visits_planned_geo"](spark, SF).collect()
    assert sum(r["visits"] for r in edges) == sum(r["visits"] for r in got.values()) - samples


def test_planned_estimates_of_graphs_too_large_for_memory(spark, monkeypatch):
    """Beyond the broadcast engine's bytes the same paths are drawn by supersteps."""
    for name in ("kpath_planned_user_type", "edge_visits_planned_trade"):
        whole = sorted(queries.QUERIES[name](spark, SF).collect())
        with monkeypatch.context() as m:
            m.setattr(planner, "BROADCAST_BYTES", 1000)
            m.setattr(sampler, "_broadcast", None)
            assert sorted(queries.QUERIES[name](spark, SF).collect()) == whole


def test_rankings_of_geo_take_in_every_vertex(spark):
    edges = [(r["src"], r["dst"]) for r in graphs.load(spark, SF, "geo").edges.collect()]
    near = neighbours(edges)
    between = Counter()
    for s in near:  # a forest: one path between two vertices
        stack, up = [s], {s: None}
        while stack:
            v = stack.pop()
            for u in near[v] - set(up):
                up[u] = v
                stack.append(u)
        for t in up:
            v = up[t]
            while t != s and v != s:
                between[v] += 0.5
                v = up[v]
    found = {r["v"]: r["visits"] for r in queries.QUERIES["kpath_planned_geo"](spark, SF).collect()}
    assert set(found) == set(near)
    first = lambda x: set(sorted(near, key=lambda v: (-x[v], v))[:10])
    assert queries.QUERIES["topk_overlap_geo"](spark, SF).first()["shared"] == len(first(found) & first(between))
    order = {v: i for i, v in enumerate(sorted(near))}
    rank = lambda x: np.array([sum(y < x[v] for y in map(x.__getitem__, near)) + (sum(y == x[v] for y in map(x.__getitem__, near)) + 1) / 2 for v in order])
    want = np.corrcoef(rank(found), rank(between))[0, 1]
    assert queries.QUERIES["rank_correlation_geo"](spark, SF).first()["spearman"] == pytest.approx(want, abs=1e-6)


def test_rejection_and_set_difference_have_one_law(spark):
    edges, n = graph(spark, "clique")
    laws = []
    for engine in ("placed_reject", "placed_scan"):
        held = sampler.build(engine, edges, n)
        rows = sampler.sample(held, 3, 20_000, 11, "broadcast", Policy(max_draws=8.0 if engine == "placed_reject" else 1.0), emit="paths", length="fixed").collect()
        laws.append(Counter(tuple(r["path"]) for r in rows))
    assert all(len(x) == 60 for x in laws)
    for law in laws:  # chi-square with 59 degrees of freedom
        assert sum((k - 20_000 / 60) ** 2 / (20_000 / 60) for k in law.values()) < 110


def test_measures(spark):
    g = queries._graph(spark, SF, "trade")
    held = sampler.build("placed_reject", g.edges, g.n)
    trace = sampler.sample(held, 5, 300, 2, "placed_reject", emit="trace").cache()
    walks = sampler.sample(held, 5, 300, 2, "placed_reject", emit="paths")
    shares = {r["branch"]: r["share"] for r in metrics.branches(trace).collect()}
    assert sum(shares.values()) == pytest.approx(1)
    draws = metrics.observed_draws(trace).first()
    means = metrics.walked_draws(walks, held.slots.select("v", "nb")).agg(F.avg("expected").alias("e"), F.avg("worst").alias("w")).first()
    assert 1 <= draws["mean_draws"] < 2 and abs(draws["mean_draws"] - means["e"]) < 0.15 and means["w"] >= means["e"]
    assert metrics.lengths(walks).agg(F.sum("walks")).first()[0] == 300
    assert metrics.volume(trace).agg(F.sum("messages")).first()[0] > 0
    even = metrics.balance(metrics.arrivals(trace, 4), "arrivals", 4).first()
    assert even["ratio"] >= 1
    run = metrics.Run("a", "g", 100, 2.0)
    assert run.rate == 50 and metrics.extrapolated(run, 1000).seconds == 20 and metrics.extrapolated(run, 1000).estimated
    assert metrics.speedup(run, metrics.Run("b", "g", 1000, 2.0)) == 10
    assert metrics.strong_efficiency(run, metrics.Run("a", "g", 100, 1.0), 2) == 1
    assert metrics.weak_efficiency(run, metrics.Run("a", "g", 200, 2.0), 2) == 1


def test_refusals_and_edges_of_the_domain(spark):
    edges, n = graph(spark, "star")
    held = placement.split(edges, n, 3, 2)
    with pytest.raises(ValueError, match="hub_degree"):
        sampler.sample(held, 6, 10)
    with pytest.raises(ValueError, match="max_draws"):
        Policy(max_draws=0.5)
    with pytest.raises(ValueError, match="engine"):
        sampler.build("other", edges, n)
    with pytest.raises(ValueError, match="emit"):
        sampler.sample(held, 3, 10, emit="x")
    assert sampler.sample(held, 3, 0).count() == 0
    alone = sampler.sample(held, 1, 20, emit="paths").collect()
    assert all(len(r["path"]) == 1 and not r["ended_early"] for r in alone)
    isolated = placement.split(edges, n + 1, 5, 2)  # a vertex without edges
    for engine in ("split_hub", "broadcast", "block"):
        rows = sampler.sample(isolated, 3, 80, 1, engine, emit="paths", blocks=2).collect()
        assert len(rows) == 80 and any(r["path"] == [n] and r["ended_early"] for r in rows)
    none = placement.split(edges.where("src < 0"), 1, 5, 2)
    assert sampler.sample(none, 2, 5, emit="paths").count() == 5


def test_nearest_vectors_of_odd_and_of_many_rows(spark, monkeypatch):
    """Equal, null, empty, zero, infinite, partly null and shorter vectors, in shares and blocks; then more rows than were once taken."""
    draw = np.random.default_rng(9)
    some = [[float(x) for x in v] for v in draw.integers(-2, 3, (70, 3))]
    odd = [None, [], [0.0] * 3, [1.0, None, 2.0], [1.0, 2.0], [2.0, 4.0], [float("inf"), 1.0, 1.0], [0.5, 1.0, 1.5]]
    rows = [*enumerate(some, 100), *enumerate(odd, 90), (None, [1.0, 2.0, 3.0])]

    def cos(e, f):
        if e is None or f is None or len(e) != len(f) or None in e + f:
            return -2
        if float("inf") in e + f:
            return 2
        size = sum(x * x for x in e) * sum(x * x for x in f)
        return round(sum(x * y for x, y in zip(e, f, strict=True)) / size**0.5, 9) if size else -2

    named = [r for r in rows if r[0] is not None]
    want = {x: [y for _, y in sorted((-cos(e, f), y) for y, f in named if y != x)[:5]] for x, e in named}
    df = spark.createDataFrame(rows, "vec_id bigint, embedding array<float>")
    for size in ((1 << 20, 512, 8192, 1 << 16), (700, 7, 4, 3)):
        for name, x in zip(("NEAR_BYTES", "NEAR_ROWS", "NEAR_COLUMNS", "NEAR_PAIRS"), size, strict=True):
            monkeypatch.setattr(graphs, name, x)
        got = {}
        for r in graphs._similar(lambda _: df).collect():
            got.setdefault(r["x"], []).append(r["y"])
        assert {k: sorted(v) for k, v in got.items()} == {k: sorted(v) for k, v in want.items()}
    monkeypatch.undo()
    base = draw.normal(size=(3_500, 4)).astype(np.float32)
    many = spark.createDataFrame([(i, base[i % 3_500].tolist()) for i in range(21_000)], "vec_id bigint, embedding array<float>")
    found = graphs._similar(lambda _: many)
    assert found.count() == 105_000 and found.where("(x - y) % 3500 <> 0 or x = y").count() == 0
    assert graphs._similar(lambda _: many.where("vec_id < 1")).count() == graphs._similar(lambda _: many.where("vec_id < 0")).count() == 0


def test_helpers(spark):
    row = spark.sql("select array(1L, 5L, 3L) p, array(1L, 2L, 1L) q").select(is_simple(F.col("p")), is_simple(F.col("q")), path_edges(F.col("p"))).first()
    assert row[0] and not row[1] and [tuple(e) for e in row[2]] == [(1, 5), (3, 5)]
    keys = spark.createDataFrame([("b",), ("a",), ("ä",), ("B",), (None,), ("a",)], "key string")
    assert {r["key"]: r["v"] for r in ids.dense(keys).collect()} == {"B": 0, "a": 1, "b": 2, "ä": 3}
    g = rmat.edges(spark, 6, 4)
    assert g.where("src >= dst").count() == 0 and g.count() == g.distinct().count() <= 256
    surface.register(spark)
    assert spark.sql("select gini(x) from values (1.0), (1.0), (1.0) t(x)").first()[0] == pytest.approx(0)
    assert spark.sql("select count(*) from trace_seeds(0, 10, 5, 100, 7)").first()[0] == 10
    spark.createDataFrame([("x", "y"), ("y", "z"), ("z", "z")], "a string, b string").createOrReplaceTempView("toy")
    surface.kpath_view(spark, "toy", 2, 100, engine="broadcast")
    assert spark.sql("select max_by(key, visits) from kpath_centrality").first()[0] == "y"
    edges, n = graph(spark, "star")
    steps = {r["place"]: (r["neighbours"], r["visited"]) for r in surface.trace_walk(spark, placement.split(edges, n, 5, 3).slots, [1, 0, 2]).collect()}
    assert steps == {0: (1, 0), 1: (11, 1), 2: (1, 1)}


def test_sources(spark, tmp_path):
    edges, n = graph(spark, "star")
    for kind in ("parquet", "orc", "json", "csv"):
        edges.write.format(kind).save(str(tmp_path / kind))
        assert sorted(map(tuple, sources.edges(spark, str(tmp_path / kind), kind).collect())) == sorted((b, a) if a > b else (a, b) for a, b in TOYS["star"])
    (tmp_path / "list.txt").write_text("# comment\n0 1\n 1\t2 \n\n")
    assert sorted(map(tuple, sources.edges(spark, str(tmp_path / "list.txt"), "text").collect())) == [(0, 1), (1, 2)]
    sources.save_slots(placement.split(edges, n, 5, 2).slots, "star_slots", 2)
    assert spark.table("star_slots").count() == 13
    spark.sql("drop table star_slots")


def children(plan):
    kids = plan.children()
    return [kids.apply(i) for i in range(kids.size())]


def test_frontier_alone_moves(spark):
    """Between the stored slots and the join of a superstep lie neither an exchange nor a sort, and nothing falls into a single partition."""
    g = queries._graph(spark, SF, "supply")
    held = sampler.build("split_hub", g.edges, g.n, 32, 4)
    first = sampler.seeds(spark, g.n, 4, 0, 100, 7, "xxhash64")
    plans, kept = [], sampler._kept

    def seen(frontier, paths):
        plans.append(frontier._jdf.queryExecution().executedPlan())
        return kept(frontier, paths)

    sampler._kept = seen
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    try:
        for engine in ("split_hub", "edge_index"):
            small = engine == "edge_index"
            list(sampler._relational(held, first, sampler.policy_of(engine, Policy()), 7, "xxhash64", 0, None, False, small, []))
    finally:
        sampler._kept = kept
        spark.conf.unset("spark.sql.adaptive.enabled")
    found = 0
    for plan in plans[1:]:
        assert "SinglePartition" not in plan.toString()
        todo = [plan]
        while todo:
            node = todo.pop()
            todo += children(node)
            if node.nodeName() == "ShuffledHashJoin":
                below = [k.toString() for k in children(node) if "slots_" in k.toString()]
                found += len(below)
                assert all("Exchange" not in x and "Sort" not in x for x in below)
    assert found >= 3


def test_waves_add_up(spark):
    """Many waves give the counts of one, from a plan of the same size, and leave no frontiers behind."""
    import glob

    g = queries._graph(spark, SF, "user_type")
    for engine in ("split_hub", "block"):
        held = sampler.build("split_hub", g.edges, g.n, 32, 4)
        one = sampler.sample(held, 3, 500, engine=engine)
        before = set(glob.glob("/tmp/checkpoints/**/frontier-*", recursive=True))
        many = sampler.sample(held, 3, 500, engine=engine, wave=50)
        assert set(glob.glob("/tmp/checkpoints/**/frontier-*", recursive=True)) <= before
        assert sorted(one.collect()) == sorted(many.collect())
        size = lambda df: len(df._jdf.queryExecution().optimizedPlan().toString().split("\n"))
        assert size(one) == size(many)


def test_stream_refresh(spark):
    edges, n = graph(spark, "path")
    new = spark.createDataFrame([(3, 0), (2, 2), (1, 0)], "src bigint, dst bigint")
    assert edge_stream.merged(edges, new).count() == 4
    assert {r["v"] for r in edge_stream.touched(placement.split(edges, n, 9, 1).slots, new).collect()} == {0, 1, 2, 3}


def test_catalogue_is_covered_by_queries():
    assert set(graphs.CATALOGUE) <= {k.removeprefix("graph_profile_") for k in queries.QUERIES}
    assert set(queries.SQL) <= set(queries.QUERIES)
