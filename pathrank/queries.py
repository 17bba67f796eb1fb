"""Queries over the given tables: (name: function of (spark, sf_dir)), and their DuckDB SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from . import oracles as O
from .functions.draws import draw
from .functions.paths import locate
from .operators import accuracy, estimate, exact, graphs, metrics, placement, sampler
from .plans import planner
from .plans.planner import Policy
from .plans.staging import staged
from .sources import rmat
from .sources.tables import table
from .streaming import edge_stream

SEED, KAPPA, SAMPLES, HUBS, SHARDS = 7, 6, 2000, 32, 4
Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}
_built: dict[tuple, tuple] = {}


def _add(name: str, query: Query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql is not None:
        SQL[name] = sql


def _graph(spark: SparkSession, sf_dir: str, name: str) -> graphs.Graph:
    """The graph of a name, kept for the session: its tables lie in the shared folder."""
    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key not in _built:
        _built[key] = graphs.weighted_supply(spark, sf_dir) if name == "supply_weighted" else graphs.load(spark, sf_dir, name)
    return _built[key]


def _placed(spark: SparkSession, sf_dir: str, name: str, engine: str = "split_hub", hub_degree: int = HUBS, shards: int = SHARDS, offset: str = "rotating", **more) -> placement.SplitGraph:
    key = (spark.sparkContext.applicationId, sf_dir, name, engine, hub_degree, shards, offset, *sorted(more))
    if key not in _built:
        g = _graph(spark, sf_dir, name)
        if more.get("kinds"):
            more["kinds"] = graphs.kinds(g)
        _built[key] = sampler.build(engine, g.edges, g.n, hub_degree, shards, offset, m=g.m, **more)
    return _built[key]


def _sample(name: str, engine: str = "split_hub", emit: str = "counts", kappa: int = KAPPA, samples: int = SAMPLES, hub_degree: int = HUBS, place: dict | None = None, **more) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        held = _placed(spark, sf_dir, name, "split_hub" if engine in ("broadcast", "block") else engine, hub_degree, **(place or {}))
        return sampler.sample(held, kappa, samples, SEED, engine, backend="md5", emit=emit, **more)

    return run


def _shown(run: Query) -> Query:
    return lambda spark, sf_dir: run(spark, sf_dir).select("walk", "len", F.array_join(F.transform("path", lambda x: x.cast("string")), ">").alias("path"))


# --- graphs -----------------------------------------------------------------------------

for _name in graphs.CATALOGUE:
    _add(
        f"graph_profile_{_name}",
        lambda spark, sf_dir, g=_name: graphs.profile(graphs.pairs(spark, sf_dir, g)).select("n", "m", "d_max", "kappa", "samples"),
        f"WITH {O.graph(O.PAIRS[_name])}, c AS (SELECT (SELECT count(*) FROM ids) AS n, (SELECT count(*) FROM e) AS m, (SELECT max(d) FROM adj) AS d_max), "
        "k AS (SELECT *, CASE WHEN n > 0 THEN greatest(CAST(floor(ln(n + m)) AS BIGINT), 1) END AS kappa FROM c) "
        "SELECT n, m, d_max, kappa, CASE WHEN n > 0 THEN CAST(floor(2 * kappa * kappa * pow(n, 0.6) * ln(n)) AS BIGINT) END AS samples FROM k",
    )
for _name in ("words", "supply"):
    _add(
        f"degree_histogram_{_name}",
        lambda spark, sf_dir, g=_name: graphs.degree_histogram(graphs.pairs(spark, sf_dir, g)),
        f"WITH {O.graph(O.PAIRS[_name])} SELECT CAST(floor(log2(d)) AS BIGINT) AS bin, count(*) AS vertices FROM adj GROUP BY 1",
    )


def _degree_summary(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = placement.degrees(_graph(spark, sf_dir, "words").edges)
    return d.agg(F.count("*").alias("n"), F.sum("d").alias("ends"), F.min("d").alias("d_min"), F.median("d").alias("d_median"), F.round(F.stddev("d"), 6).alias("d_deviation"), F.max_by("v", F.struct("d", "v")).alias("largest"))


_add("degree_summary", _degree_summary, f"WITH {O.graph(O.PAIRS['words'])} SELECT count(*) AS n, CAST(sum(d) AS BIGINT) AS ends, min(d) AS d_min, median(d) AS d_median, round(stddev(d), 6) AS d_deviation, arg_max(v, (d, v)) AS largest FROM adj")
_add("vertex_ids_supply", lambda spark, sf_dir: _graph(spark, sf_dir, "supply").vertices.select("v", "key"), f"WITH {O.graph(O.PAIRS['supply'])} SELECT v, key FROM ids")

# --- placement --------------------------------------------------------------------------

for _name, _least in (("words", 256), ("user_type", 16)):
    _add(
        f"hub_set_{_name}",
        lambda spark, sf_dir, g=_name, k=_least: placement.hubs(placement.degrees(_graph(spark, sf_dir, g).edges), k, 16).select("v", "d", "shards", "offset"),
        f"WITH {O.graph(O.PAIRS[_name])} SELECT v, d, 16 AS shards, CAST(v % 16 AS INTEGER) AS \"offset\" FROM adj WHERE d >= {_least}",
    )
_add(
    "hub_set_adaptive",
    lambda spark, sf_dir: placement.hubs(placement.degrees(_graph(spark, sf_dir, "words").edges), 256, "adaptive", cap=500).select("v", "d", "shards", "offset"),
    f"WITH {O.graph(O.PAIRS['words'])}, h AS (SELECT v, d, CAST(ceil(d / 500.0) AS INTEGER) AS shards FROM adj WHERE d >= 256) SELECT v, d, shards, CAST(v % shards AS INTEGER) AS \"offset\" FROM h",
)
for _key, _offset, _start in (("slots_round_robin", "none", "0"), ("slots_rotating", "rotating", f"v % {SHARDS}")):
    _add(
        _key,
        lambda spark, sf_dir, o=_offset: _placed(spark, sf_dir, "supply", offset=o).slots.select("v", "shard", "d", "is_hub", F.array_join(F.transform("nb", lambda x: x.cast("string")), ",").alias("nb")),
        f"WITH {O.graph(O.PAIRS['supply'])}, listed AS (SELECT v, d, unnest(nb) AS u, unnest(range(d)) AS i FROM adj), "
        f"dealt AS (SELECT v, d, u, i, CASE WHEN d >= {HUBS} THEN CAST((i + {_start}) % {SHARDS} AS INTEGER) ELSE 0 END AS shard FROM listed) "
        f"SELECT v, shard, d, d >= {HUBS} AS is_hub, string_agg(CAST(u AS VARCHAR), ',' ORDER BY i) AS nb FROM dealt GROUP BY v, shard, d",
    )
for _key, _offset, _start in (("shard_balance_none", "none", "0"), ("shard_balance_rotating", "rotating", "v % 16")):
    _add(
        _key,
        lambda spark, sf_dir, o=_offset: placement.shard_sizes(_placed(spark, sf_dir, "words", "split_hub", 256, 16, o), 16),
        f"WITH {O.graph(O.PAIRS['words'])}, listed AS (SELECT v, unnest(range(d)) AS i FROM adj WHERE d >= 256) "
        f"SELECT 'hub' AS kind, (i + {_start}) % 16 AS place, count(*) AS entries FROM listed GROUP BY 2 UNION ALL SELECT 'plain', v % 16, CAST(sum(d) AS BIGINT) FROM adj WHERE d < 256 GROUP BY 2",
    )


def _locate_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    shard, local = locate(F.col("id"), 4)
    moved, _ = locate(F.col("id"), 4, 3)
    return spark.range(13).select("id", shard.alias("shard"), local.alias("local"), moved.alias("shard_from_3"))


_add("locate_table", _locate_table, "SELECT range AS id, CAST(range % 4 AS INTEGER) AS shard, range // 4 AS local, CAST((range + 3) % 4 AS INTEGER) AS shard_from_3 FROM range(13)")

# --- plans ------------------------------------------------------------------------------

#: Name, n, m, printed number of paths in millions, printed kappa of six public graphs.
PRINTED = (("orkut", 3_000_000, 117_000_000, 74, 18), ("livejournal", 4_850_000, 43_000_000, 102, 18), ("twitter", 42_000_000, 1_200_000_000, 580, 21), ("friendster", 66_000_000, 1_800_000_000, 857, 22), ("hostgraph", 89_000_000, 1_900_000_000, 1000, 22), ("uk-web", 106_000_000, 3_300_000_000, 1200, 22))


def _plan_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = [(g, n, m, planner.kappa(n, m), planner.kappa(n, m, "directed"), planner.samples(n, k, 0.2) // 1_000_000, k, t) for g, n, m, t, k in PRINTED]
    return spark.createDataFrame(rows, "graph string, n bigint, m bigint, kappa_once bigint, kappa_twice bigint, millions bigint, kappa_printed bigint, millions_printed bigint")


_add(
    "plan_table_one",
    _plan_table,
    "SELECT graph, CAST(n AS BIGINT) AS n, CAST(m AS BIGINT) AS m, CAST(floor(ln(n + m)) AS BIGINT) AS kappa_once, CAST(floor(ln(n + 2 * m)) AS BIGINT) AS kappa_twice, CAST(floor(floor(2 * k * k * pow(n, 0.6) * ln(n)) / 1000000) AS BIGINT) AS millions, CAST(k AS BIGINT) AS kappa_printed, CAST(t AS BIGINT) AS millions_printed FROM (VALUES "
    + ", ".join(f"('{g}', {n}::BIGINT, {m}::BIGINT, {t}, {k})" for g, n, m, t, k in PRINTED)
    + ") AS x(graph, n, m, t, k)",
)


def _error_bounds(spark: SparkSession, sf_dir: str) -> DataFrame:
    n = _graph(spark, sf_dir, "geo_small").n
    rows = [(a, round(planner.error_bound(n, a)[0], 6), round(planner.error_bound(n, a)[1], 9), planner.samples(n, 4, a)) for a in (-0.5, -0.25, 0.0, 0.2, 0.5)]
    return spark.createDataFrame(rows, "alpha double, bound double, probability double, samples bigint")


_add("error_bounds", _error_bounds, f"WITH {O.graph(O.PAIRS['geo_small'])}, c AS (SELECT count(*) AS n FROM ids) SELECT CAST(alpha AS DOUBLE) AS alpha, round(pow(n, 0.5 + alpha), 6) AS bound, round(1 - 1.0 / (n * n), 9) AS probability, CAST(floor(32 * pow(n, 1 - 2 * alpha) * ln(n)) AS BIGINT) AS samples FROM c, (VALUES (-0.5::DOUBLE), (-0.25), (0.0), (0.2), (0.5)) AS a(alpha)")

# --- walks ------------------------------------------------------------------------------


def _walk_seeds(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sampler.seeds(spark, _graph(spark, sf_dir, "supply").n, KAPPA, 0, SAMPLES, SEED, "md5").select("walk", F.col("len").cast("bigint").alias("len"), "source")


_add("walk_seeds", _walk_seeds, f"WITH {O.graph(O.PAIRS['supply'])}, {O.seeds(KAPPA, SAMPLES, SEED)} SELECT walk, len, source FROM seeds")

_SUPPLY = O.PAIRS["supply"]
_ORACLE = {"split_hub": {"hub_degree": HUBS}, "placed_reject": {}, "placed_scan": {"max_draws": 1.0}, "edge_index": {"max_draws": float(1 << 40), "attempts": 300}, "broadcast": {"hub_degree": HUBS}, "block": {"hub_degree": HUBS}}
for _engine in sampler.ENGINES:
    few = 500 if _engine == "edge_index" else SAMPLES
    _add(f"walks_{_engine}", _shown(_sample("supply", _engine, "paths", samples=few)), O.walk_rows(_SUPPLY, KAPPA, few, SEED, **_ORACLE[_engine]))
    _add(f"visits_{_engine}", _sample("supply", _engine, samples=few), O.visit_rows(_SUPPLY, KAPPA, few, SEED, **_ORACLE[_engine]))
for _name in ("user_type", "geo", "host_page", "trade"):
    for _engine in ("split_hub", "placed_reject", "placed_scan"):
        _add(f"visits_{_engine}_{_name}", _sample(_name, _engine), O.visit_rows(O.PAIRS[_name], KAPPA, SAMPLES, SEED, **_ORACLE[_engine]))
_add("visits_split_hub_words", _sample("words", "split_hub", hub_degree=256, place={"shards": 16}), O.visit_rows(O.PAIRS["words"], KAPPA, SAMPLES, SEED, hub_degree=256))
_add("visits_broadcast_words", _sample("words", "broadcast", hub_degree=256, place={"shards": 16}), O.visit_rows(O.PAIRS["words"], KAPPA, SAMPLES, SEED, hub_degree=256))
_add("visits_threshold_1", _sample("trade", policy=Policy(max_draws=1.0), samples=1000), O.visit_rows(O.PAIRS["trade"], KAPPA, 1000, SEED, hub_degree=HUBS, max_draws=1.0))
# words has vertices of twice as many neighbours as a path has vertices, where these rules part
for _key, _policy, _more in (("strict", Policy(), {}), ("inclusive", Policy(inclusive=True), {"inclusive": True}), ("4", Policy(max_draws=4.0), {"max_draws": 4.0}), ("tight", Policy(tight=True), {"tight": True})):
    _add(f"walks_threshold_{_key}", _shown(_sample("words", "split_hub", "paths", policy=_policy, hub_degree=256, place={"shards": 16})), O.walk_rows(O.PAIRS["words"], KAPPA, SAMPLES, SEED, hub_degree=256, **_more))
_add("visits_hubs_inline", _sample("user_type", place={"hub_lookup": "inline"}), SQL["visits_split_hub_user_type"])
_add("visits_fixed_length", lambda spark, sf_dir: estimate.from_paths(sampler.sample(_placed(spark, sf_dir, "trade"), KAPPA, 1000, SEED, "broadcast", backend="md5", emit="paths", length="fixed")), O.visit_rows(O.PAIRS["trade"], KAPPA, 1000, SEED, hub_degree=HUBS).replace(f"1 + {O.draw(SEED, 'range', repr('L'), '0')} % {KAPPA} AS len", f"{KAPPA} AS len"))
_add("visits_counted_at_the_end", lambda spark, sf_dir: estimate.from_paths(_sample("supply", "split_hub", "paths")(spark, sf_dir)), SQL["visits_split_hub"])


def _edge_visits(name: str) -> Query:
    return lambda spark, sf_dir: estimate.kpath_edges(_placed(spark, sf_dir, name), KAPPA, SAMPLES, seed=SEED, backend="md5")


for _name in ("trade", "geo"):
    _add(f"edge_visits_{_name}", _edge_visits(_name), O.edge_visit_rows(O.PAIRS[_name], KAPPA, SAMPLES, SEED, hub_degree=HUBS))
_add("plain_walk_visits", _sample("supply", "placed_reject", policy=Policy(simple=False)), O.visit_rows(_SUPPLY, KAPPA, SAMPLES, SEED, simple=False))
_add("restart_walk_visits", _sample("supply", "placed_reject", policy=Policy(simple=False), restart=15, source=0), O.visit_rows(_SUPPLY, KAPPA, SAMPLES, SEED, simple=False, restart=15, source=0))
_add("pattern_walk_visits", _sample("cust_part", "placed_scan", samples=1000, pattern=["c", "p"], place={"kinds": True}), O.visit_rows(O.PAIRS["cust_part"], KAPPA, 1000, SEED, pattern=["c", "p"]))
_WEIGHTS = "SELECT 's' || l_suppkey AS a, 'p' || l_partkey AS b, CAST(sum(l_quantity) AS BIGINT) AS weight FROM lineitem GROUP BY 1, 2"
_add("weighted_walk_visits", _sample("supply_weighted", "placed_scan", kappa=3, samples=400, weighted=True, place={"weight": "weight"}), O.visit_rows(_SUPPLY, 3, 400, SEED, weights=_WEIGHTS))

# --- estimates and exact answers ----------------------------------------------------------


def _kpath(spark: SparkSession, sf_dir: str) -> DataFrame:
    held = _placed(spark, sf_dir, "geo")
    rows = estimate.kpath(held, KAPPA, SAMPLES, seed=SEED, backend="md5", engine="broadcast")
    return rows.select("v", "visits", F.round("estimate", 9).alias("estimate"))


_add("kpath_estimate_geo", _kpath, O.walks(O.PAIRS["geo"], KAPPA, SAMPLES, SEED, hub_degree=HUBS) + f", c AS (SELECT cur, count(*) AS k FROM w GROUP BY cur) SELECT v, coalesce(k, 0) AS visits, round(coalesce(k, 0) * ((SELECT count(*) FROM ids) / {SAMPLES}.0::DOUBLE), 9) AS estimate FROM ids LEFT JOIN c ON cur = v")


# The queries above and below draw few and short paths, so that SQL can replay them. These draw
# as many and as long ones as the error bound asks for; SQL enumerates them too slowly. The planner
# picks the engine: a graph too large to be in memory everywhere is walked by supersteps.


def _planned(name: str) -> Query:
    return lambda spark, sf_dir: estimate.kpath(_placed(spark, sf_dir, name), seed=SEED, engine="auto")


def _planned_edges(name: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        held = _placed(spark, sf_dir, name)
        kappa = planner.kappa(held.n, held.m)
        return estimate.kpath_edges(held, kappa, planner.samples(held.n, kappa), seed=SEED, engine=estimate.chosen_engine(held))

    return run


for _name in ("supply", "words", "user_type", "geo", "host_page", "trade"):
    _add(f"kpath_planned_{_name}", _planned(_name))
for _name in ("trade", "geo"):
    _add(f"edge_visits_planned_{_name}", _planned_edges(_name))
_add("top_planned_geo", lambda spark, sf_dir: estimate.top(_planned("geo")(spark, sf_dir), 10))


def _estimated(**more) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        rows = estimate.kpath(_placed(spark, sf_dir, "geo"), KAPPA, SAMPLES, seed=SEED, backend="md5", engine="broadcast", **more)
        return rows.select("v", "visits", F.round("estimate", 9).alias("estimate"))

    return run


def _estimate_sql(factor: str, where: str = "", **more) -> str:
    found = O.walks(O.PAIRS["geo"], KAPPA, SAMPLES, SEED, hub_degree=HUBS, **more) + f", c AS (SELECT cur, count(*) AS k FROM w{where} GROUP BY cur)"
    return found + f" SELECT v, coalesce(k, 0) AS visits, round(coalesce(k, 0) * ({factor}), 9) AS estimate FROM ids LEFT JOIN c ON cur = v"


_SHARE = f"(SELECT count(*) FROM ids) / {SAMPLES}.0::DOUBLE"
_add("kpath_scale_count", _estimated(scale="count"), _estimate_sql("1.0::DOUBLE"))
_add("kpath_scale_length_sum", _estimated(scale="length_sum"), _estimate_sql(f"{KAPPA} * {_SHARE}"))
_add("kpath_source_not_counted", _estimated(count_source=False), _estimate_sql(_SHARE, " WHERE len(path) > 1"))
_add("kpath_lengths_in_edges", _estimated(length_unit="edges"), _estimate_sql(_SHARE, least=2))
_add("kpath_engine_chosen", lambda spark, sf_dir: estimate.kpath(_placed(spark, sf_dir, "geo"), KAPPA, SAMPLES, seed=SEED, backend="md5", engine="auto").select("v", "visits", F.round("estimate", 9).alias("estimate")), _estimate_sql(_SHARE))


def _top(spark: SparkSession, sf_dir: str) -> DataFrame:
    return estimate.top(_sample("geo", "split_hub")(spark, sf_dir), 10, "visits")


_add("top_visited_geo", _top, O.walks(O.PAIRS["geo"], KAPPA, SAMPLES, SEED, hub_degree=HUBS) + " SELECT cur AS v, count(*) AS visits FROM w GROUP BY cur ORDER BY visits DESC, v LIMIT 10")


def _top_by_kind(spark: SparkSession, sf_dir: str) -> DataFrame:
    seen = _sample("supply", "broadcast")(spark, sf_dir).join(graphs.kinds(_graph(spark, sf_dir, "supply")), "v")
    rank = F.row_number().over(Window.partitionBy("kind").orderBy(F.desc("visits"), "v"))
    return seen.withColumn("rank", rank.cast("bigint")).where("rank <= 5")


_add("top_visited_by_kind", _top_by_kind, O.walks(_SUPPLY, KAPPA, SAMPLES, SEED, hub_degree=HUBS) + ", c AS (SELECT cur AS v, count(*) AS visits FROM w GROUP BY cur), r AS (SELECT v, visits, substr(key, 1, 1) AS kind, row_number() OVER (PARTITION BY substr(key, 1, 1) ORDER BY visits DESC, v) AS rank FROM c JOIN ids USING (v)) SELECT * FROM r WHERE rank <= 5")

for _key, _name, _k in (("exact_kpath_geo_small", "geo_small", 4), ("exact_kpath_host_page", "host_page", 4), ("exact_kpath_user_type_k3", "user_type", 3)):
    _add(_key, lambda spark, sf_dir, g=_name, k=_k: exact.kpath(_graph(spark, sf_dir, g).edges, k).select("v", F.round("centrality", 9).alias("centrality")), O.exact_ctes(O.PAIRS[_name], _k) + " SELECT v, round(centrality, 9) AS centrality FROM exact")
_add("exact_kpath_edges_geo_small", lambda spark, sf_dir: exact.kpath(_graph(spark, sf_dir, "geo_small").edges, 3, length_unit="edges").select("v", F.round("centrality", 9).alias("centrality")), O.exact_ctes(O.PAIRS["geo_small"], 3, edges=True) + " SELECT v, round(centrality, 9) AS centrality FROM exact")
_add("betweenness_sampled_user_type", lambda spark, sf_dir: exact.betweenness(_graph(spark, sf_dir, "user_type").edges, sources=20, seed=SEED).select("v", F.round("betweenness", 6).alias("betweenness")), O.betweenness(O.PAIRS["user_type"], 4, sources=20, seed=SEED))
for _name, _levels in (("user_type", 4), ("geo_small", 4), ("trade", 4)):
    _add(f"betweenness_{_name}", lambda spark, sf_dir, g=_name: exact.betweenness(_graph(spark, sf_dir, g).edges).select("v", F.round("betweenness", 6).alias("betweenness")), O.betweenness(O.PAIRS[_name], _levels))


def _accuracy(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = _graph(spark, sf_dir, "geo_small")
    found = estimate.kpath(_placed(spark, sf_dir, "geo_small"), 4, 4000, seed=SEED, backend="md5", engine="broadcast")
    row = accuracy.errors(found, exact.kpath(g.edges, 4), g.n)
    return row.select(*[F.round(c, 6).alias(c) for c in ("max_error", "mean_error", "bound", "within")])


_ERRORS = O.exact_ctes(O.PAIRS["geo_small"], 4) + ", " + O.walks(O.PAIRS["geo_small"], 4, 4000, SEED, hub_degree=HUBS).split("GROUP BY v),\n", 1)[1] + """,
c AS (SELECT cur, count(*) AS k FROM w GROUP BY cur),
off AS (SELECT abs(coalesce(k, 0) * (SELECT count(*) FROM ids) / 4000.0 - centrality) AS off, pow((SELECT count(*) FROM ids), 0.7) AS bound FROM exact LEFT JOIN c ON cur = exact.v)"""
_add("accuracy_geo_small", _accuracy, _ERRORS + " SELECT round(CAST(max(off) AS DOUBLE), 6) AS max_error, round(CAST(avg(off) AS DOUBLE), 6) AS mean_error, round(max(bound), 6) AS bound, round(avg(CASE WHEN off <= bound THEN 1.0 ELSE 0.0 END), 6) AS within FROM off")
_add("within_bound_geo_small", lambda spark, sf_dir: _accuracy(spark, sf_dir).select("within"), _ERRORS + " SELECT round(avg(CASE WHEN off <= bound THEN 1.0 ELSE 0.0 END), 6) AS within FROM off")


ALPHAS = (0.1, 0.2, 0.3, 0.4)


def _alphas(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Errors against the exact values with as many paths as each alpha asks for."""
    g, held = _graph(spark, sf_dir, "geo_small"), _placed(spark, sf_dir, "geo_small")
    truth, rows = exact.kpath(g.edges, 4), None
    for alpha in ALPHAS:
        found = estimate.kpath(held, 4, alpha=alpha, seed=SEED, backend="md5", engine="broadcast")
        row = accuracy.errors(found, truth, g.n, alpha).select(F.lit(alpha).alias("alpha"), F.lit(planner.samples(g.n, 4, alpha)).cast("bigint").alias("samples"), *[F.round(c, 6).alias(c) for c in ("max_error", "mean_error", "bound", "within")])
        rows = row if rows is None else rows.union(row)
    return rows


# geo_small has 130 vertices from sf0.01 on; its path numbers are written out, as range() takes no subquery
_ALPHA_SQL = " UNION ALL ".join(
    O.whole(
        _ERRORS.replace(f"range({4000})", f"range({planner.samples(130, 4, x)})").replace("/ 4000.0", f"/ {planner.samples(130, 4, x)}.0").replace("0.7)", f"{0.5 + x})")
        + f" SELECT {x}::DOUBLE AS alpha, CAST({planner.samples(130, 4, x)} AS BIGINT) AS samples, round(CAST(max(off) AS DOUBLE), 6) AS max_error, round(CAST(avg(off) AS DOUBLE), 6) AS mean_error, round(max(bound), 6) AS bound, round(avg(CASE WHEN off <= bound THEN 1.0 ELSE 0.0 END), 6) AS within FROM off"
    )
    for x in ALPHAS
)
_add("alpha_sweep_geo_small", _alphas, _ALPHA_SQL)


def _ranked(spark: SparkSession, sf_dir: str, name: str) -> tuple[DataFrame, DataFrame]:
    """(estimate, betweenness) of a graph; SQL replays the few paths of geo_small, geo takes as many and as long ones as planned."""
    few = {"kappa": 4, "samples": 4000, "backend": "md5"} if name == "geo_small" else {}
    found = estimate.kpath(_placed(spark, sf_dir, name), seed=SEED, engine="broadcast", **few)
    return found, exact.betweenness(_graph(spark, sf_dir, name).edges).withColumn("betweenness", F.round("betweenness", 6))


def _topk(name: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        found, between = _ranked(spark, sf_dir, name)
        return accuracy.topk_overlap(found, "visits", between, "betweenness", 10)

    return run


def _spearman(name: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        found, between = _ranked(spark, sf_dir, name)
        return accuracy.rank_correlation(found, "visits", between, "betweenness").select(F.round("spearman", 6).alias("spearman"))

    return run


_RANKED = O.betweenness(O.PAIRS["geo_small"], 4).replace("SELECT ids.v AS v, round", ", bc AS (SELECT ids.v AS v, round", 1).replace("b.d > 0 GROUP BY a.v)\n, bc", "b.d > 0 GROUP BY a.v),\nbc", 1) + "), " + O.walks(O.PAIRS["geo_small"], 4, 4000, SEED, hub_degree=HUBS).split("GROUP BY v),\n", 1)[1] + ", c AS (SELECT ids.v AS v, count(cur) AS k FROM ids LEFT JOIN w ON cur = ids.v GROUP BY ids.v)"
_add("topk_overlap_geo_small", _topk("geo_small"), _RANKED + ", t AS (SELECT count(*) AS shared FROM (SELECT v FROM c ORDER BY k DESC, v LIMIT 10) AS x WHERE v IN (SELECT v FROM bc ORDER BY betweenness DESC, v LIMIT 10)) SELECT CAST(10 AS BIGINT) AS k, shared, shared / 10.0::DOUBLE AS overlap FROM t")
_add("rank_correlation_geo_small", _spearman("geo_small"), _RANKED + ", r AS (SELECT rank() OVER (ORDER BY k) + (count(*) OVER (PARTITION BY k) - 1) / 2.0::DOUBLE AS x, rank() OVER (ORDER BY betweenness) + (count(*) OVER (PARTITION BY betweenness) - 1) / 2.0::DOUBLE AS y FROM c JOIN bc USING (v)) SELECT round(corr(x, y), 6) AS spearman FROM r")
_add("topk_overlap_geo", _topk("geo"))
_add("rank_correlation_geo", _spearman("geo"))

# --- cost measures ------------------------------------------------------------------------


def _trace(spark: SparkSession, sf_dir: str, name: str, engine: str = "split_hub", **more) -> DataFrame:
    return staged(_sample(name, engine, "trace", **more)(spark, sf_dir), "trace")


def _draws(spark: SparkSession, sf_dir: str) -> DataFrame:
    held = _placed(spark, sf_dir, "trade", "placed_reject")
    paths = sampler.sample(held, KAPPA, SAMPLES, SEED, "placed_reject", backend="md5", emit="paths")
    row = metrics.walked_draws(paths, held.slots.select("v", "nb")).agg(F.count("*").alias("steps"), F.round(F.avg("expected"), 6).alias("expected"), F.round(F.avg("worst"), 6).alias("worst"))
    return row


_STEPS = O.walks(O.PAIRS["trade"], KAPPA, SAMPLES, SEED)
_add("expected_draws_trade", _draws, _STEPS + ", p AS (SELECT path[1:len(path) - 1] AS so_far, path[len(path) - 1] AS v FROM w WHERE len(path) > 1), m AS (SELECT d, len(so_far) AS size, len(list_intersect(nb, so_far)) AS seen FROM p JOIN adj USING (v)) SELECT count(*) AS steps, round(avg(d / (d - seen)::DOUBLE), 6) AS expected, round(avg(CASE WHEN d > size THEN d / (d - size)::DOUBLE END), 6) AS worst FROM m")


def _observed(spark: SparkSession, sf_dir: str) -> DataFrame:
    return metrics.observed_draws(_trace(spark, sf_dir, "trade", "placed_reject")).select("branch", "accepted", "draws", F.round("mean_draws", 6).alias("mean_draws"))


_LATER = ", lead(cur) OVER (PARTITION BY walk ORDER BY len(path)) AS later"
_MET = f"SELECT w.*, d, nb, later FROM (SELECT *{_LATER} FROM w) AS w JOIN adj ON v = cur WHERE len(path) < w.len"
_add("observed_draws_trade", _observed, _STEPS + f", met AS ({_MET}), t AS (SELECT 1 + len(list_filter(range(64), lambda t: t < list_position(list_transform(range(64), lambda q: nb[1 + {O.draw(SEED, 'walk', 'len(path)', 'q')} % d]), later) - 1)) AS used FROM met WHERE d > len(path) AND d < 2.0 * (d - len(path))) SELECT 'reject' AS branch, count(*) AS accepted, CAST(sum(used) AS BIGINT) AS draws, round(avg(used), 6) AS mean_draws FROM t")


def _branches(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _trace(spark, sf_dir, "user_type").where("branch <> 'seed' and (accepted or done)").groupBy("branch").agg(F.count("*").alias("steps"))


_TYPED = O.walks(O.PAIRS["user_type"], KAPPA, SAMPLES, SEED, hub_degree=HUBS)
_add("branch_mix", _branches, _TYPED + f", met AS ({_MET}) SELECT CASE WHEN d >= {HUBS} THEN 'hub' WHEN d > len(path) AND d < 2.0 * (d - len(path)) THEN 'reject' WHEN later IS NULL THEN 'dead_end' ELSE 'scan' END AS branch, count(*) AS steps FROM met GROUP BY 1")
_add("length_mix", lambda spark, sf_dir: metrics.lengths(_sample("user_type", "broadcast", "paths")(spark, sf_dir)).select(F.col("len").cast("bigint").alias("len"), F.col("size").cast("bigint").alias("size"), "walks", "early"), _TYPED + ", z AS (SELECT walk, max(len) AS len, max(len(path)) AS size FROM w GROUP BY walk) SELECT len, size, count(*) AS walks, CAST(sum(CASE WHEN size < len THEN 1 ELSE 0 END) AS BIGINT) AS early FROM z GROUP BY 1, 2")


def _volume(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bytes of paths that travel, by path size (retries left out)."""
    return _trace(spark, sf_dir, "user_type", "placed_scan").where("accepted and not done").groupBy(F.col("size").cast("bigint").alias("size")).agg(F.count("*").alias("messages"), F.sum(8 * F.col("size")).cast("bigint").alias("bytes"))


_add("message_volume", _volume, O.walks(O.PAIRS["user_type"], KAPPA, SAMPLES, SEED, max_draws=1.0) + " SELECT len(path) AS size, count(*) AS messages, CAST(sum(8 * len(path)) AS BIGINT) AS bytes FROM w WHERE len(path) < w.len GROUP BY 1")


def _per_engine(rows: Callable[[DataFrame], DataFrame], runs: dict[str, dict], name: str = "user_type") -> Query:
    """What `rows` makes of the trace of each run, run by run."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        out = None
        for setting, more in runs.items():
            more = dict(more)
            part = rows(_trace(spark, sf_dir, name, more.pop("engine", "split_hub"), **more)).withColumn("setting", F.lit(setting))
            out = part if out is None else out.unionByName(part)
        return out

    return run


def _engines_sql(select: str, runs: dict[str, dict], name: str = "user_type") -> str:
    """The same select over `tried` of each run."""
    defaults = {"kappa": KAPPA, "hub_degree": HUBS}
    return " UNION ALL ".join(O.whole(O.tried(O.PAIRS[name], **{**defaults, **more}, samples=SAMPLES, seed=SEED) + f" SELECT '{setting}' AS setting, {select}") for setting, more in runs.items())


_SPLIT = {"split_hub": {"hub_degree": 16}, "placed_reject": {"engine": "placed_reject"}, "placed_scan": {"engine": "placed_scan"}}
_SPLIT_SQL = {"split_hub": {"hub_degree": 16}, "placed_reject": {"hub_degree": 1 << 62}, "placed_scan": {"hub_degree": 1 << 62, "max_draws": 1.0}}
_OWNER = f"{O.draw(0, 'cur', repr('P'), 'shard')} % 16"
_add("arrival_balance", _per_engine(lambda t: metrics.balance(metrics.arrivals(t, 16, "md5"), "arrivals", 16), _SPLIT), _engines_sql(f"max(k) AS largest, sum(k) / 16.0::DOUBLE AS mean, max(k) / (sum(k) / 16.0::DOUBLE) AS ratio FROM (SELECT {_OWNER} AS place, count(*) AS k FROM tried GROUP BY 1) AS places", _SPLIT_SQL))


def _costs(trace: DataFrame) -> DataFrame:
    """Steps worked on, draws, retries and bytes of paths that travelled: what a run costs, whatever the machine."""
    row = trace.where("branch <> 'seed'")
    return row.agg(F.count("*").alias("steps"), F.sum("used").cast("bigint").alias("draws"), F.sum((~F.col("accepted") & ~F.col("done")).cast("bigint")).alias("retries"), F.sum(F.when(F.col("accepted") & ~F.col("done"), 8 * F.col("size"))).cast("bigint").alias("bytes"))


_COSTS = "count(*) AS steps, CAST(sum(draws) AS BIGINT) AS draws, CAST(count(*) - count(DISTINCT (walk, size)) AS BIGINT) AS retries, (SELECT CAST(sum(8 * len(path)) AS BIGINT) FROM w WHERE len(path) > 1 AND len(path) < w.len) AS bytes FROM tried"
_BY_KAPPA = {f"kappa {k}": {"kappa": k} for k in (2, 4, 6)}
_add("kappa_sweep_costs", _per_engine(_costs, _BY_KAPPA), _engines_sql(_COSTS, _BY_KAPPA))
_BY_HUBS = {f"hub_degree {d}": {"hub_degree": d} for d in (8, 16, 64)}
_add("hub_sweep_costs", _per_engine(_costs, _BY_HUBS), _engines_sql(_COSTS, _BY_HUBS))
_BY_DRAWS = {f"max_draws {x}": x for x in (1.0, 1.5, 2.0, 4.0)}
_add("draws_sweep_costs", _per_engine(_costs, {k: {"policy": Policy(max_draws=x)} for k, x in _BY_DRAWS.items()}), _engines_sql(_COSTS, {k: {"max_draws": x} for k, x in _BY_DRAWS.items()}))

_STEPS_OF = _per_engine(lambda t: t.where("branch <> 'seed'").select("branch", F.col("used").cast("bigint").alias("draws")), _SPLIT)
_STEPS_SQL = _engines_sql("branch, CAST(draws AS BIGINT) AS draws FROM tried", _SPLIT_SQL)
_add("steps_rollup", lambda spark, sf_dir: _STEPS_OF(spark, sf_dir).rollup("setting", "branch").agg(F.count("*").alias("steps"), F.sum("draws").alias("draws"), F.grouping_id().cast("bigint").alias("level")), f"SELECT setting, branch, count(*) AS steps, CAST(sum(draws) AS BIGINT) AS draws, CAST(grouping_id(setting, branch) AS BIGINT) AS level FROM ({_STEPS_SQL}) AS t GROUP BY ROLLUP (setting, branch)")
_add("steps_cube", lambda spark, sf_dir: _STEPS_OF(spark, sf_dir).cube("setting", "branch").agg(F.count("*").alias("steps"), F.max("draws").alias("most")), f"SELECT setting, branch, count(*) AS steps, max(draws) AS most FROM ({_STEPS_SQL}) AS t GROUP BY CUBE (setting, branch)")
_add("steps_pivot", lambda spark, sf_dir: _STEPS_OF(spark, sf_dir).groupBy("branch").pivot("setting", list(_SPLIT)).agg(F.count(F.lit(1))), f"SELECT branch, {', '.join(f'nullif(count(*) FILTER (setting = {chr(39)}{e}{chr(39)}), 0) AS {e}' for e in _SPLIT)} FROM ({_STEPS_SQL}) AS t GROUP BY branch")

# --- generator, reports, streams ------------------------------------------------------------


def _bit(bit: int) -> str:
    return f"({O.draw(42, 'range', repr(str(bit)), '0')} % 100)"


_RX = " + ".join(f"CASE WHEN {_bit(b)} >= 76 THEN {1 << (7 - b)} ELSE 0 END" for b in range(8))
_RY = " + ".join(f"CASE WHEN {_bit(b)} BETWEEN 57 AND 75 OR {_bit(b)} >= 95 THEN {1 << (7 - b)} ELSE 0 END" for b in range(8))
_RMAT = f"SELECT DISTINCT CAST(least(x, y) AS BIGINT) AS src, CAST(greatest(x, y) AS BIGINT) AS dst FROM (SELECT {_RX} AS x, {_RY} AS y FROM range(1024)) AS r WHERE x <> y"
_add("rmat_edges_s8", lambda spark, sf_dir: rmat.edges(spark, 8, 4, backend="md5"), _RMAT)
_add("rmat_profile", lambda spark, sf_dir: graphs.profile(rmat.edges(spark, 8, 4, backend="md5").select(F.col("src").cast("string").alias("a"), F.col("dst").cast("string").alias("b"))).select("n", "m", "d_max"), f"WITH r AS ({_RMAT}), d AS (SELECT v, count(*) AS d FROM (SELECT src AS v FROM r UNION ALL SELECT dst FROM r) AS b GROUP BY v) SELECT count(*) AS n, CAST(sum(d) // 2 AS BIGINT) AS m, max(d) AS d_max FROM d")

_add("stream_edges_once", lambda spark, sf_dir: edge_stream.drained(edge_stream.edges(edge_stream.events(spark, sf_dir), "3650 days"), "append").select("user_id", "event_type"), "SELECT DISTINCT user_id, event_type FROM events")
_add("stream_edges_tumbling", lambda spark, sf_dir: edge_stream.drained(edge_stream.tumbling(edge_stream.events(spark, sf_dir), late="3650 days"), "complete"), "SELECT date_trunc('day', ts)::TIMESTAMP AS start, event_type, count(*) AS events FROM events GROUP BY 1, 2")
_add(
    "stream_edges_session",
    lambda spark, sf_dir: edge_stream.drained(edge_stream.sessions(edge_stream.events(spark, sf_dir), late="3650 days"), "complete"),
    "WITH s AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS opens FROM events), "
    "g AS (SELECT user_id, ts, sum(opens) OVER (PARTITION BY user_id ORDER BY ts) AS n FROM s) SELECT user_id, min(ts) AS start, max(ts) + INTERVAL 30 MINUTE AS \"end\", count(*) AS events FROM g GROUP BY user_id, n",
)
_add("stream_user_next", lambda spark, sf_dir: edge_stream.drained(edge_stream.consecutive(edge_stream.events(spark, sf_dir)), "append"), "SELECT event_type, day, a, b FROM (SELECT event_type, strftime(ts, '%Y-%m-%d') AS day, user_id AS a, lead(user_id) OVER (PARTITION BY event_type, strftime(ts, '%Y-%m-%d') ORDER BY ts, event_id) AS b FROM events) AS f WHERE b IS NOT NULL")
_add("knn_edges", lambda spark, sf_dir: graphs.pairs(spark, sf_dir, "vec_knn"), O.PAIRS["vec_knn"])
_add("clean_doc_source", lambda spark, sf_dir: graphs.pairs(spark, sf_dir, "clean_doc_source"), O.PAIRS["clean_doc_source"])


def _slice(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Supply edges of a time slice, hubs taken out, and what that leaves of the whole."""
    rows = table(spark, sf_dir, "lineitem").where("l_shipdate >= timestamp '1995-01-01' and l_shipdate < timestamp '1996-01-01' and l_quantity >= 10")
    return rows.select(F.concat(F.lit("s"), "l_suppkey").alias("a"), F.concat(F.lit("p"), "l_partkey").alias("b")).distinct()


_add("edges_of_a_year", _slice, "SELECT DISTINCT 's' || l_suppkey AS a, 'p' || l_partkey AS b FROM lineitem WHERE l_shipdate >= TIMESTAMP '1995-01-01' AND l_shipdate < TIMESTAMP '1996-01-01' AND l_quantity >= 10")


def _without_hubs(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = _graph(spark, sf_dir, "words")
    return graphs.without(g, placement.hubs(placement.degrees(g.edges), 256)).agg(F.count("*").alias("edges"))


def _induced(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = _graph(spark, sf_dir, "words")
    return graphs.induced(g, placement.hubs(placement.degrees(g.edges), 256))


_add("edges_without_hubs", _without_hubs, f"WITH {O.graph(O.PAIRS['words'])} SELECT count(*) AS edges FROM e JOIN adj x ON x.v = src JOIN adj y ON y.v = dst WHERE x.d < 256 AND y.d < 256")
_add("edges_among_hubs", _induced, f"WITH {O.graph(O.PAIRS['words'])} SELECT src, dst FROM e JOIN adj x ON x.v = src JOIN adj y ON y.v = dst WHERE x.d >= 256 AND y.d >= 256")
