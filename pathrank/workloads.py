"""The experiments as workloads: each returns rows of (workload, graph, engine, setting, samples, seconds, rate, estimated, ...).

Building a graph is left out of every time. Run one with
`python -m pathrank.workloads NAME [SF_DIR]`, where NAME is a key of WORKLOADS.
"""

from __future__ import annotations

import json
import os
import subprocess
import sys
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .operators import accuracy, estimate, exact, graphs, metrics, placement, sampler
from .plans import planner
from .plans.planner import Policy
from .sources import rmat

BASELINES = ("placed_reject", "placed_scan")


def _rmat(spark: SparkSession, scale: int) -> graphs.Graph:
    found = rmat.edges(spark, scale)
    return graphs.of_pairs(found.select(F.col("src").cast("string").alias("a"), F.col("dst").cast("string").alias("b")))


def _graph(spark: SparkSession, sf_dir: str, name: str) -> graphs.Graph:
    return _rmat(spark, int(name.removeprefix("rmat_"))) if name.startswith("rmat_") else graphs.load(spark, sf_dir, name)


def _build(g: graphs.Graph, engine: str, hub_degree: int = 64, shards: int = 16) -> placement.SplitGraph:
    return sampler.build("split_hub" if engine in ("broadcast", "block") else engine, g.edges, g.n, hub_degree, shards, m=g.m)


def _run(name: str, held: placement.SplitGraph, graph: str, engine: str, kappa: int, samples: int, setting: str, policy: Policy = Policy(), **more) -> dict:
    run = metrics.timed(engine, graph, samples, lambda: sampler.sample(held, kappa, samples, engine=engine, policy=policy, **more))
    return {"workload": name, "graph": graph, "engine": engine, "setting": setting, "samples": samples, "seconds": run.seconds, "rate": run.rate, "estimated": False}


def _warm(held: placement.SplitGraph, engine: str) -> None:
    """Compiles the steps before a time starts."""
    metrics.timed(engine, "", 100, lambda: sampler.sample(held, 3, 100, engine=engine))


def draws_sweep(spark: SparkSession, sf_dir: str, samples: int = 20_000, engine: str = "split_hub") -> list[dict]:
    """Rate against max_draws for several kappa, up to the 20 of the published runs, on the split structure."""
    out = []
    for graph in ("rmat_12", "words"):
        held = _build(_graph(spark, sf_dir, graph), engine)
        _warm(held, engine)
        out += [_run("draws", held, graph, engine, k, samples, f"kappa={k} max_draws={r}", Policy(max_draws=r)) for k in (5, 10, 20) for r in (1.0, 1.5, 2.0, 4.0, 8.0)]
    return out


def hub_sweep(spark: SparkSession, sf_dir: str, samples: int = 10_000, kappa: int = 10) -> list[dict]:
    """Rate against hub_degree, as multiples of the shards, with the balance of arrivals at their owners."""
    out = []
    for graph in ("words", "supply"):
        g = _graph(spark, sf_dir, graph)
        for least in (8, 16, 32, 64, 256, placement.NEVER):
            least = max(least, kappa - 1)
            held = _build(g, "split_hub", least)
            _warm(held, "split_hub")
            row = _run("hubs", held, graph, "split_hub", kappa, samples, f"hub_degree={least if least < placement.NEVER else 'never'}")
            trace = sampler.sample(held, kappa, samples, emit="trace")
            out.append(row | {"arrival_ratio": metrics.balance(metrics.arrivals(trace, 16), "arrivals", 16).first()["ratio"]})
    return out


def kappa_sweep(spark: SparkSession, sf_dir: str, samples: int = 50_000, engine: str = "split_hub") -> list[dict]:
    """Rate and path bytes against kappa."""
    out = []
    for graph in ("words", "user_type"):
        held = _build(_graph(spark, sf_dir, graph), engine)
        _warm(held, engine)
        for k in (2, 5, 10, 15, 20):
            row = _run("kappa", held, graph, engine, k, samples, f"kappa={k}")
            sizes = sampler.sample(held, k, samples, engine=engine, emit="paths").select(F.size("path").alias("n"))
            out.append(row | {"path_bytes": sizes.agg(F.sum(4 * F.col("n") * (F.col("n") - 1))).first()[0]})
    return out


def _worker_rows(spark: SparkSession, sf_dir: str, workers: int, kind: str, graph: str, runs: list[tuple[str, int, int]]) -> list[dict]:
    """Timed runs (engine, paths, planned paths) at the session's number of workers."""
    g, out = _graph(spark, sf_dir, graph), []
    for engine, few, planned in runs:
        held = _build(g, engine)
        _warm(held, engine)
        k = 10 if kind == "weak" else planner.kappa(g.n, g.m)
        planned = planned or planner.samples(g.n, k, 0.2)
        few = min(few, planned)
        row = _run(kind, held, graph, engine, k, few, f"workers={workers}")
        run = metrics.Run(engine, graph, few, row["seconds"])
        whole = run if few == planned else metrics.extrapolated(run, planned)
        out.append(row | {"workers": workers, "timed": few, "samples": planned, "seconds": whole.seconds, "estimated": whole.estimated})
    return out


def _elsewhere(sf_dir: str, workers: int, kind: str, graph: str, runs: list[tuple[str, int, int]]) -> list[dict]:
    """The same in a process of its own with `workers` cores, so that nothing but their number differs."""
    told = json.dumps([sf_dir, workers, kind, graph, runs])
    done = subprocess.run([sys.executable, "-m", "pathrank.workloads", "--worker", told], capture_output=True, text=True, check=True, cwd=os.path.dirname(os.path.dirname(os.path.abspath(__file__))))
    return [json.loads(x) for x in done.stdout.splitlines() if x.startswith("{")]


def weak_scaling(spark: SparkSession | None, sf_dir: str, workers: tuple[int, ...] = (1, 2, 4), scale: int = 12, per_worker: int = 10_000, fewer: int = 500) -> list[dict]:
    """R-MAT graphs that double with the workers, as many paths for each of them, and a smaller number for the baselines; efficiency against one worker."""
    out = []
    for i, w in enumerate(workers):
        runs = [(e, n * w, n * w) for e, n in (("split_hub", per_worker), ("split_hub", fewer), *((b, fewer) for b in BASELINES))]
        out += _elsewhere(sf_dir, w, "weak", f"rmat_{scale + i}", runs)
    return _efficient(out, lambda one, many, w: metrics.weak_efficiency(one, many, w), lambda r: (r["engine"], r["samples"] // r["workers"]))


def strong_scaling(spark: SparkSession | None, sf_dir: str, workers: tuple[int, ...] = (1, 2, 4), graphs_: tuple[str, ...] = ("supply", "words"), few: int = 20_000, fewest: int = 500) -> list[dict]:
    """The planned path number (alpha 0.2) of a graph over more and more workers; where fewer paths are timed the time is scaled up and marked."""
    out = []
    for graph in graphs_:
        for w in workers:
            out += _elsewhere(sf_dir, w, "strong", graph, [("split_hub", few, 0), ("placed_reject", few, 0), ("placed_scan", fewest, 0)])
    return _efficient(out, lambda one, many, w: metrics.strong_efficiency(one, many, w), lambda r: (r["engine"], r["graph"]))


def _efficient(rows: list[dict], measure: Callable[[metrics.Run, metrics.Run, int], float], group: Callable[[dict], tuple]) -> list[dict]:
    runs = [metrics.Run(r["engine"], r["graph"], r["samples"], r["seconds"], r["estimated"]) for r in rows]
    one = {group(r): x for r, x in zip(rows, runs, strict=True) if r["workers"] == 1}
    ours = {(r["workers"], r["graph"], r["samples"]): x for r, x in zip(rows, runs, strict=True) if r["engine"] == "split_hub"}
    return [r | {"efficiency": measure(one[group(r)], x, r["workers"]), "gain_of_split_hub": metrics.speedup(x, ours[r["workers"], r["graph"], r["samples"]])} for r, x in zip(rows, runs, strict=True)]


def graph_table(spark: SparkSession, sf_dir: str) -> list[dict]:
    """Size, largest degree, path number and length of every graph of the catalogue."""
    return [{"workload": "table", "graph": g, **graphs.profile(graphs.pairs(spark, sf_dir, g)).first().asDict()} for g in graphs.CATALOGUE]


def no_gain(spark: SparkSession, sf_dir: str, samples: int = 20_000) -> list[dict]:
    """Graphs without hubs beside graphs with: the gain comes from the degrees, not from the size."""
    out = []
    for graph in ("copurchase", "cust_part", "words", "user_type"):
        g = _graph(spark, sf_dir, graph)
        for engine in ("split_hub", *BASELINES):
            held = _build(g, engine)
            row = _run("gain", held, graph, engine, 10, samples, "kappa=10")
            trace = sampler.sample(held, 10, samples, engine=engine, emit="trace")
            out.append(row | {"arrival_ratio": metrics.balance(metrics.arrivals(trace, 16), "arrivals", 16).first()["ratio"]})
    return out


def extrapolation(spark: SparkSession, sf_dir: str, samples: int = 200_000) -> list[dict]:
    """A hundredth timed and scaled up, beside the whole run."""
    held = _build(_graph(spark, sf_dir, "words"), "broadcast")
    few = _run("extrapolation", held, "words", "broadcast", 10, samples // 100, "a hundredth")
    guess = metrics.extrapolated(metrics.Run("broadcast", "words", samples // 100, few["seconds"]), samples)
    return [few | {"setting": "scaled up", "samples": samples, "seconds": guess.seconds, "estimated": True}, _run("extrapolation", held, "words", "broadcast", 10, samples, "whole")]


def betweenness_recovery(spark: SparkSession, sf_dir: str, samples: int = 50_000, k: int = 20) -> list[dict]:
    """Overlap and rank correlation with exact betweenness."""
    out = []
    for graph in ("geo_small", "user_type", "host_href", "supply"):
        g = _graph(spark, sf_dir, graph)
        found = estimate.kpath(_build(g, "broadcast"), None, samples, engine="broadcast")
        truth = exact.betweenness(g.edges)
        out.append({"workload": "recovery", "graph": graph, "samples": samples, **accuracy.topk_overlap(found, "estimate", truth, "betweenness", k).first().asDict(), **accuracy.rank_correlation(found, "estimate", truth, "betweenness").first().asDict()})
    return out


def alpha_sweep(spark: SparkSession, sf_dir: str) -> list[dict]:
    """Path number, time and error against alpha."""
    out = []
    for graph in ("geo_small", "host_page"):
        g = _graph(spark, sf_dir, graph)
        held, truth = _build(g, "broadcast"), exact.kpath(g.edges, 4)
        for alpha in (0.0, 0.1, 0.2, 0.3, 0.4):
            samples = planner.samples(g.n, 4, alpha)
            row = _run("alpha", held, graph, "broadcast", 4, samples, f"alpha={alpha}")
            found = estimate.kpath(held, 4, samples, engine="broadcast")
            out.append(row | accuracy.errors(found, truth, g.n, alpha).first().asDict())
    return out


def edge_variant(spark: SparkSession, sf_dir: str, samples: int = 20_000) -> list[dict]:
    """Edges most travelled."""
    out = []
    for graph in ("trade", "geo"):
        held = _build(_graph(spark, sf_dir, graph), "broadcast")
        rows = estimate.kpath_edges(held, 6, samples, engine="broadcast").orderBy(F.desc("visits"), "src", "dst").limit(5).collect()
        out += [{"workload": "edges", "graph": graph, "samples": samples, **r.asDict()} for r in rows]
    return out


def storage_balance(spark: SparkSession, sf_dir: str, shards: int = 16) -> list[dict]:
    """Entries of hubs per shard place, dealt from shard 0 and from rotating starts."""
    g = _graph(spark, sf_dir, "words")
    out = []
    for offset in ("none", "rotating"):
        held = placement.split(g.edges, g.n, 64, shards, offset, m=g.m)
        sizes = placement.shard_sizes(held, shards).where("kind = 'hub'")
        out.append({"workload": "storage", "graph": "words", "setting": offset, **metrics.balance(sizes, "entries", shards).first().asDict()})
    return out


WORKLOADS: dict[str, Callable[..., list[dict]]] = {
    "draws": draws_sweep,
    "hubs": hub_sweep,
    "kappa": kappa_sweep,
    "weak": weak_scaling,
    "strong": strong_scaling,
    "table": graph_table,
    "gain": no_gain,
    "extrapolation": extrapolation,
    "recovery": betweenness_recovery,
    "alpha": alpha_sweep,
    "edges": edge_variant,
    "storage": storage_balance,
}


def frame(spark: SparkSession, rows: list[dict]) -> DataFrame:
    """Rows of a workload as a DataFrame: its names and settings, and a map of its numbers."""
    names = ("workload", "graph", "engine", "setting")
    flat = [(*(str(r.get(k, "")) for k in names), {k: float(v) for k, v in r.items() if k not in names and v is not None}) for r in rows]
    return spark.createDataFrame(flat, "workload string, graph string, engine string, setting string, measures map<string,double>")


def _session(workers: str) -> SparkSession:
    n = str(os.cpu_count()) if workers == "*" else workers
    spark = SparkSession.builder.master(f"local[{workers}]").config("spark.sql.shuffle.partitions", n).config("spark.driver.memory", "8g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def main() -> None:
    if sys.argv[1] == "--worker":
        sf_dir, workers, kind, graph, runs = json.loads(sys.argv[2])
        rows = _worker_rows(_session(str(workers)), sf_dir, workers, kind, graph, runs)
    else:
        name, sf_dir = sys.argv[1], (sys.argv[2] if len(sys.argv) > 2 else "/root/testdata/sf0.01")
        rows = WORKLOADS[name](None if name in ("weak", "strong") else _session("*"), sf_dir)
    for row in rows:
        print(json.dumps(row, default=float))


if __name__ == "__main__":
    main()
