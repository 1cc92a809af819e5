"""The published experiments on stand-in graphs: modes, workers, chunks, schedules and phases, timed."""

from __future__ import annotations

import time
import uuid

from pyspark.sql import DataFrame, SparkSession

from edgemine.model import LabeledGraph, ParallelPolicy
from edgemine.plans import metrics
from edgemine.plans.miner import mine

SERIAL = ParallelPolicy(high=False, low=False, workers=1, schedule="serial")


def policy_of(mode: str, workers: int) -> ParallelPolicy:
    """A mode on so many workers: patterns in flight (high), tasks of one pattern (low), or both."""
    if mode == "high":
        return ParallelPolicy(high=True, low=False, workers=workers)
    if mode == "low":
        return ParallelPolicy(high=False, low=True, tasks=workers)
    if mode == "both":
        return ParallelPolicy(high=True, low=True, workers=workers, tasks=workers)
    if mode == "serial":
        return SERIAL
    raise ValueError(f"mode is serial, high, low or both, not {mode}")


def timed(graph: LabeledGraph, min_freq: int, policy: ParallelPolicy, repeats: int = 1, order: str = "depth", **how) -> dict:
    """The fastest of some runs: seconds, the part that read the graph, and the fingerprint, which must not change."""
    best, marks = None, set()
    for _ in range(repeats):
        start = time.perf_counter()
        result = mine(graph, min_freq, order=order, parallel=policy, **how)
        seconds = time.perf_counter() - start
        marks.add(result.fingerprint())
        if best is None or seconds < best["seconds"]:
            best = {"seconds": seconds, "t_read": result.metrics["t_read"], "patterns": result.counters["patterns_by_size"], "maps": result.counters["n_maps"], "phases": {k: round(v, 3) for k, v in result.metrics.items()}}
    if len(marks) != 1:
        raise RuntimeError("runs of one mode differ")
    return best | {"fingerprint": marks.pop()}


def mode_runs(graph: LabeledGraph, name: str, min_freq: int, modes=("high", "low", "both"), workers=(2, 4), repeats: int = 1, serial_repeats: int = 1, **how) -> list[dict]:
    """Serial and parallel runs of one graph and threshold; raises if a mode finds anything else than the serial run."""
    base = timed(graph, min_freq, SERIAL, serial_repeats, **how)
    runs = [{"graph": name, "min_freq": min_freq, "mode": "serial", "workers": 1, **base}]
    for mode in modes:
        for p in workers:
            run = timed(graph, min_freq, policy_of(mode, p), repeats, **how)
            if run["fingerprint"] != base["fingerprint"]:
                raise RuntimeError(f"{mode} on {p} workers found something else than the serial run")
            runs.append({"graph": name, "min_freq": min_freq, "mode": mode, "workers": p, **run})
    return runs


def speedups(spark: SparkSession, runs: list[dict]) -> DataFrame:
    """Speed-up, efficiency, marginal gain and super-linearity of measured runs; each run's own read time is left out."""
    serial = {(r["graph"], r["min_freq"]): r["seconds"] - r["t_read"] for r in runs if r["mode"] == "serial"}
    rows = [(r["graph"], r["min_freq"], r["mode"], r["workers"], r["seconds"] - r["t_read"], 0.0, serial[r["graph"], r["min_freq"]]) for r in runs]
    table = spark.createDataFrame(rows, "graph string, min_freq int, mode string, workers int, seconds double, t_read double, serial double")
    return metrics.speedup_table(table).select("graph", "min_freq", "mode", "workers", "seconds", "speedup", "efficiency", "marginal", "superlinear")


def schedules(graph: LabeledGraph, min_freq: int, workers: int = 4, repeats: int = 1, **how) -> list[dict]:
    """High-level parallelism under each way of handing patterns to workers."""
    kinds = {"queue": (1, "queue"), "queues": (3, "queue"), "fixed": (1, "fixed"), "static": (1, "static")}
    return [{"schedule": name, **timed(graph, min_freq, ParallelPolicy(high=True, low=False, workers=workers, schedule=how_, queues=q), repeats, **how)} for name, (q, how_) in kinds.items()]


def chunked(graph: LabeledGraph, min_freq: int, chunks=(50, 5000), repeats: int = 1, **how) -> list[dict]:
    """Low-level parallelism with few and with a hundred times as many embeddings a task."""
    return [{"chunk": c, **timed(graph, min_freq, ParallelPolicy(high=False, low=True, chunk=c), repeats, **how)} for c in chunks]


def phases(spark: SparkSession, graph: LabeledGraph, min_freq: int, workers=(1, 3), **how) -> dict[str, list[dict]]:
    """Stage costs of registering extensions in low-level runs: the tasks' own sets and their merge."""
    out = {}
    for p in workers:
        group = f"register-{uuid.uuid4().hex}"
        mine(graph, min_freq, parallel=policy_of("low", p), job_group=group, **how)
        out[f"low on {p}"] = metrics.stage_profile(spark, group)
    return out
