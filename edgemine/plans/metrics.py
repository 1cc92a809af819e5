"""Cost and accuracy measures: speed-ups, efficiency, phases, support gaps."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def speedup(serial: float, parallel: float, read: float) -> float:
    """Ratio of times without input; each graph's own measured read time."""
    return (serial - read) / (parallel - read)


def efficiency(gain: float, workers: int) -> float:
    return gain / workers


def speedup_table(runs: DataFrame) -> DataFrame:
    """``runs(graph, min_freq, mode, workers, seconds, t_read, serial)`` with speed-up, efficiency, marginal gain, and super-linearity."""
    gain = (F.col("serial") - F.col("t_read")) / (F.col("seconds") - F.col("t_read"))
    w = Window.partitionBy("graph", "min_freq", "mode").orderBy("workers")
    out = runs.withColumn("speedup", F.round(gain, 2)).withColumn("efficiency", F.round(gain / F.col("workers"), 3))
    out = out.withColumn("marginal", F.round(F.lag("seconds").over(w) / F.col("seconds"), 3))
    return out.withColumn("superlinear", F.col("efficiency") > 1)


def support_gap(upper: DataFrame, exact: DataFrame, greedy: DataFrame) -> DataFrame:
    """One row: how the pattern sets of the three measures differ (precision and recall against exact)."""
    u, e, g = (df.select("code", F.col("support").alias(n)) for df, n in ((upper, "u"), (exact, "e"), (greedy, "g")))
    met = u.join(e, "code", "full_outer").join(g, "code", "full_outer")
    both = lambda a, b: F.count_if(F.col(a).isNotNull() & F.col(b).isNotNull())
    n = lambda a: F.count(F.col(a))
    return met.agg(
        n("u").alias("n_upper"),
        n("e").alias("n_exact"),
        n("g").alias("n_greedy"),
        (both("u", "e") / n("u")).alias("precision_upper"),
        (both("u", "e") / n("e")).alias("recall_upper"),
        (both("g", "e") / n("g")).alias("precision_greedy"),
        (both("g", "e") / n("e")).alias("recall_greedy"),
        F.max(F.col("u") - F.col("e")).alias("max_upper_gap"),
        F.max(F.col("e") - F.col("g")).alias("max_greedy_gap"),
    )


#: Published seconds of the parallel runs (graph, threshold, mode, workers, seconds), serial seconds and read times.
SERIAL = {("compound", 500): 31.94, ("compound", 100): 93.96, ("compound", 50): 282.15, ("aviation", 1750): 358.27, ("aviation", 1500): 771.82, ("aviation", 1250): 1503.49, ("aviation", 1000): 3909.95}
READ = {"compound": 2.5, "aviation": 5.93}
PUBLISHED = {
    ("compound", 500, "high"): {2: 17.01, 4: 14.76, 8: 13.89, 16: 14.00, 30: 13.97},
    ("compound", 500, "low"): {2: 32.51, 4: 31.52, 8: 37.95, 16: 42.18, 30: 49.56},
    ("compound", 500, "both"): {2: 17.52, 4: 14.88, 8: 15.80, 16: 29.85, 30: 44.37},
    ("compound", 100, "high"): {2: 48.86, 4: 27.12, 8: 16.82, 16: 15.05, 30: 14.52},
    ("compound", 100, "low"): {2: 94.36, 4: 92.18, 8: 112.17, 16: 133.40, 30: 116.31},
    ("compound", 100, "both"): {2: 48.38, 4: 27.27, 8: 61.52, 16: 315.94, 30: 281.83},
    ("compound", 50, "high"): {2: 142.02, 4: 62.73, 8: 34.44, 16: 19.40, 30: 15.06, 60: 15.80},
    ("compound", 50, "low"): {2: 283.19, 4: 293.6, 8: 400.55, 16: 262.82, 30: 197.27},
    ("compound", 50, "both"): {2: 140.47, 4: 81.18, 8: 242.09, 16: 513.39, 30: 581.04},
    ("aviation", 1750, "high"): {8: 54.92, 30: 21.74, 60: 18.85},
    ("aviation", 1750, "low"): {60: 171.04},
    ("aviation", 1500, "high"): {8: 112.30, 30: 39.40, 60: 33.99},
    ("aviation", 1250, "high"): {8: 209.08, 30: 67.54, 60: 56.56},
    ("aviation", 1000, "high"): {8: 490.38, 30: 155.33, 60: 158.14},
}


def stage_profile(spark: SparkSession, job_group: str) -> list[dict]:
    """Costs of the stages that a job group ran, in order, as the scheduler keeps them (while Spark remembers them).

    run_ms: time in tasks; longest_ms and median_ms of one task; wait_ms: tasks waiting for shuffled blocks (the
    barrier between partial and merged sets); delay_ms: from handing a task out to its start and back; bytes shuffled and spilled.
    """
    from statistics import median

    store, tracker, out, seen = spark.sparkContext._jsc.sc().statusStore(), spark.sparkContext.statusTracker(), [], set()
    for job in sorted(tracker.getJobIdsForGroup(job_group)):
        info = tracker.getJobInfo(job)
        for stage in sorted(info.stageIds) if info else ():
            if stage in seen:
                continue
            seen.add(stage)
            try:
                data = store.lastStageAttempt(stage)
            except Exception:  # the store has let go of it, or it was never submitted
                continue
            if str(data.status()) != "COMPLETE":
                continue
            tasks = store.taskList(stage, data.attemptId(), 100_000)
            times, delays = [], []
            for i in range(tasks.size()):
                t = tasks.apply(i)
                if t.duration().isDefined():
                    times.append(int(t.duration().get()))
                    delays.append(int(t.schedulerDelay()))
            if not times:
                continue
            out.append(
                {"job": job, "stage": stage, "tasks": len(times), "run_ms": int(data.executorRunTime()), "longest_ms": max(times), "median_ms": float(median(times)), "wait_ms": int(data.shuffleFetchWaitTime()),
                 "delay_ms": sum(delays), "rows_in": int(data.inputRecords() + data.shuffleReadRecords()), "read_bytes": int(data.shuffleReadBytes()), "shuffle_bytes": int(data.shuffleWriteBytes()), "spill_bytes": int(data.diskBytesSpilled())}
            )
    return out


def profile_table(spark: SparkSession, profiles: dict[str, list[dict]]) -> DataFrame:
    """One row a run and part: the tasks' own sets (stages that read no shuffle) and the merge (stages that do)."""
    rows = []
    for run, stages in profiles.items():
        for part in ("parallel", "merge"):
            some = [s for s in stages if (s["read_bytes"] > 0) == (part == "merge")]
            if some:
                total = lambda k, some=some: sum(s[k] for s in some)
                uneven = max(s["longest_ms"] / max(1.0, s["median_ms"]) for s in some)
                rows.append((run, part, len(some), total("tasks"), total("run_ms"), uneven, total("wait_ms"), total("delay_ms"), total("rows_in") / total("tasks"), total("shuffle_bytes"), total("spill_bytes")))
    return spark.createDataFrame(rows, "run string, part string, stages int, tasks int, run_ms bigint, longest_to_median double, wait_ms bigint, delay_ms bigint, rows_a_task double, shuffle_bytes bigint, spill_bytes bigint")
