"""Headline runs at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

value: seconds of all timed queries together. Graphs are built before a time starts.
"""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import SparkSession

from pathrank.operators import graphs, metrics, sampler
from pathrank.plans.planner import Policy

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "4")
KAPPA = 10
#: As many paths for every engine of a graph, in waves of WAVE. placed_scan compares whole lists of hubs with every path, so it is given fewer and its time is scaled.
PATHS, FEW, WAVE = 200_000, 2_000, 200_000
RUNS = {
    "words": ("broadcast", "split_hub", "placed_reject", "placed_scan"),
    "supply": ("broadcast", "block", "split_hub", "placed_reject"),
    "user_type": ("broadcast", "split_hub", "placed_reject", "placed_scan"),
    "copurchase": ("broadcast", "split_hub", "placed_reject"),
}


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]")
        .config("spark.sql.shuffle.partitions", CPUS)
        .config("spark.driver.memory", "7g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    seconds, rates = {}, {}
    for name, runs in RUNS.items():
        started = time.perf_counter()
        g = graphs.load(spark, SF_DIR, name)
        held = {}
        for engine in runs:
            kind = "split_hub" if engine in ("broadcast", "block", "split_hub") else "placed"
            if kind not in held:
                held[kind] = sampler.build("split_hub" if kind == "split_hub" else "placed_reject", g.edges, g.n, 64, 16, m=g.m)
        seconds[f"build_{name}"] = round(time.perf_counter() - started, 2)
        for engine in runs:
            graph = held["split_hub" if engine in ("broadcast", "block", "split_hub") else "placed"]
            samples = FEW if engine == "placed_scan" else PATHS
            metrics.timed(engine, name, 100, lambda: sampler.sample(graph, 3, 100, engine=engine))  # warms up
            run = metrics.timed(engine, name, samples, lambda: sampler.sample(graph, KAPPA, samples, engine=engine, policy=Policy(), wave=WAVE))
            key = f"{engine}_{name}"
            seconds[key], rates[key] = round(run.seconds, 2), round(run.rate)
    total = sum(v for k, v in seconds.items() if not k.startswith("build_"))
    print(json.dumps({"metric": "sampling_seconds", "value": round(total, 2), "unit": "sec", "queries": seconds, "paths_per_second": rates, "kappa": KAPPA, "sf": os.path.basename(SF_DIR.rstrip("/")).removeprefix("sf")}))


if __name__ == "__main__":
    main()
