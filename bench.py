"""Times the headline queries and prints one JSON line; with ``--speedups`` the modes of the published experiments instead."""

from __future__ import annotations

import json
import os
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

from pyspark.sql import SparkSession

from edgemine import workloads
from edgemine.plans import experiments, metrics
from edgemine.plans.miner import mine
from edgemine.sources.builders import GRAPHS

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
#: Workload, graph, threshold at scale 0.1; every run goes on until no pattern is left.
RUNS = [
    ("w1_rings_high_threshold", "order_rings", 5000),
    ("w2_rings_middle", "order_rings", 2500),
    ("w3_rings_low_threshold", "order_rings", 1000),
    ("w4_forest_high_threshold", "order_forest", 5000),
    ("w5_forest_upper_middle", "order_forest", 4000),
    ("w6_forest_lower_middle", "order_forest", 3000),
    ("w7_forest_low_threshold", "order_forest", 2000),
]
QUERIES = ["gstats_order_forest", "seed_order_forest", "cherry_order_rings", "triangle_order_rings"]
#: Graph and threshold at scale 0.01 of the mode experiments, whose patterns are plans of their own.
MODE_RUNS = [("order_rings", 1500), ("order_forest", 1500)]


def session(cpus: str) -> SparkSession:
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", cpus)
        .config("spark.driver.memory", "16g")
        .config("spark.scheduler.mode", "FAIR")  # so that patterns of several workers share the tasks
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def headline() -> dict:
    spark = session(CPUS)
    scale = spark.read.parquet(f"{SF_DIR}/orders.parquet").count() / 150_000
    times, notes = {}, {}
    graphs = {}
    for name, graph, f in RUNS:
        if graph not in graphs:
            start = time.perf_counter()
            graphs[graph] = GRAPHS[graph](spark, SF_DIR)
            times[f"read_{graph}"] = round(time.perf_counter() - start, 2)
        result = mine(graphs[graph], max(2, round(f * scale)))
        times[name] = round(result.metrics["t_total"], 2)
        maps = result.counters["n_maps"]
        notes[name] = {"maps": maps, "patterns": result.counters["patterns_by_size"], "maps_per_s": round(maps / result.metrics["t_total"]), **{k: round(v, 2) for k, v in result.metrics.items()}}
    for name in QUERIES:
        start = time.perf_counter()
        workloads.queries()[name](spark, SF_DIR).write.format("noop").mode("overwrite").save()
        times[name] = round(time.perf_counter() - start, 2)
    spark.stop()
    return {"metric": "total_seconds", "value": round(sum(times.values()), 2), "unit": "sec", "queries": times, "sf": round(scale * 0.1, 4), "cpus": int(CPUS), "notes": notes}


def speedups(repeats: int = 1) -> dict:
    """Modes on 1, 2 and 4 workers, schedules, chunks and phases; the fastest of ``repeats`` runs each, read time left out."""
    spark = session(CPUS)
    scale = spark.read.parquet(f"{SF_DIR}/orders.parquet").count() / 15_000
    found: dict = {"sf": round(scale * 0.01, 4), "cpus": int(CPUS), "repeats": repeats}
    for name, per_unit in MODE_RUNS:
        graph = GRAPHS[name](spark, SF_DIR)
        f = max(2, round(per_unit * scale))
        runs = experiments.mode_runs(graph, name, f, repeats=repeats, serial_repeats=min(2, repeats))
        found[name] = {"min_freq": f, "patterns": runs[0]["patterns"], "maps": runs[0]["maps"], "speedups": [r.asDict() for r in experiments.speedups(spark, runs).orderBy("mode", "workers").collect()]}
        found[name]["schedules"] = {r["schedule"]: round(r["seconds"] - r["t_read"], 2) for r in experiments.schedules(graph, f, repeats=repeats)}
        found[name]["chunks"] = {r["chunk"]: round(r["seconds"] - r["t_read"], 2) for r in experiments.chunked(graph, f, repeats=repeats)}
        found[name]["phases"] = [r.asDict() for r in metrics.profile_table(spark, experiments.phases(spark, graph, f)).collect()]
    spark.stop()
    return found


def main(args: list[str]) -> None:
    print(json.dumps(speedups(int(args[1]) if len(args) > 1 else 4) if args[:1] == ["--speedups"] else headline()))


if __name__ == "__main__":
    main(sys.argv[1:])
