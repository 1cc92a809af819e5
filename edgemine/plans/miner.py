"""The miner: grows frequent patterns edge by edge from the frequent edge types.

Completeness: an embedding of a child contains one of the child's generating parent, the
parent's embeddings are complete, so extending only from the generating parent finds all.
Exact support never grows with the pattern, which is what lets infrequent patterns end a
branch; for greedy and upper measures the result can depend on the branch taken.

Orders differ in what comes next: ``breadth`` takes a whole size, ``frontier`` sibling patterns
up to a number of embeddings and then their children first (several such batches in flight), ``depth`` one pattern.  Modes differ
in what one step is: with both levels parallel, all of that in one plan; else each pattern is a
plan of its own, in one task (high only, several patterns in flight; serial, one) or dealt to
several (low only).  Between steps rows are written to the shared folder, so a lost executor
costs one step and lineage stays short.
"""

from __future__ import annotations

import threading
import time
from collections import Counter
from dataclasses import dataclass, field, replace

from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from edgemine.functions.canonical import code_from_text, code_text
from edgemine.model import EMBEDDINGS, Budget, BudgetExceeded, LabeledGraph, MiningResult, ParallelPolicy
from edgemine.operators.extend import BROADCAST_CHILDREN, Pattern, accepted_children, extend, materialize, register_extensions, seed_embeddings, seeds, tables_of
from edgemine.operators.prepare import incidence, labelled_edges, prune_edges
from edgemine.operators.support import BITS, WIDE, support
from edgemine.plans import schedule
from edgemine.session import bucketed, dropped, like, reread, settle, written


#: Incidence rows up to which it is broadcast to the steps of single patterns (about 50 bytes each); larger ones are joined by shuffle.
BROADCAST_INCIDENCE = 500_000
#: Incidence rows in a partition of the copy that the steps of the frontier order share.
PLACED = 1_000_000
#: Edges of a component up to which a graph is dealt by component, and edges in a part then.
DEALT_COMPONENT, DEALT_PART = 20_000, 50_000


@dataclass
class _Run:
    graph: LabeledGraph
    inc: DataFrame
    min_freq: int
    kind: str
    bounds: tuple
    dedup: str
    max_edges: int | None
    max_vertices: int | None
    policy: ParallelPolicy
    budget: Budget
    keep: bool
    small: bool
    group: str | None
    parts: int | None = None  # parts by component, where the graph is dealt so
    local: int | None = None  # edges of the largest component, where they are numbered in each
    patterns: list[Pattern] = field(default_factory=list)
    kept: list[DataFrame] = field(default_factory=list)
    seen: set[int] = field(default_factory=set)
    codes: dict[int, tuple] = field(default_factory=dict)
    lock: threading.Lock = field(default_factory=threading.Lock)
    phases: Counter = field(default_factory=Counter)

    def laid_out(self, rows: DataFrame, parents: list[Pattern]) -> DataFrame:
        """How the rows of a step are dealt to tasks."""
        p = self.policy
        if not p.low:
            return rows.coalesce(1)
        if p.chunk is not None:
            return rows.repartition(max(1, -(-sum(x.n_emb for x in parents) // p.chunk)))
        return rows if p.tasks is None else rows.repartition(p.tasks)

    def timed(self, name: str, start: float) -> float:
        now = time.perf_counter()
        with self.lock:
            self.phases[name] += now - start
        return now

    def registered(self, raw: DataFrame) -> list:
        """The distinct descriptors; more than the budget allows never reach the driver."""
        context, most = raw.sparkSession.sparkContext, self.budget.max_descriptors
        if self.group is not None:
            context.setJobGroup(self.group, "register extensions")
        try:
            found = register_extensions(raw).limit(most + 1).collect()
        finally:
            if self.group is not None:
                context.setLocalProperty("spark.jobGroup.id", None)
        if len(found) > most:
            raise BudgetExceeded(f"more than {most} candidate descriptors")
        return found


def _expand(run: _Run, parents: list[Pattern], rows: DataFrame) -> tuple[list[Pattern], DataFrame | None]:
    """The frequent children of some patterns and their embeddings.

    The extensions are made once: counting them fills a cache that the children's embeddings are read from.  In a graph dealt by
    component no step shuffles embeddings, so they are made again where they are read instead, and only frequent children are written.
    """
    if run.max_edges is not None and parents[0].k >= run.max_edges:
        return [], None
    at = time.perf_counter()
    dealt = run.parts is not None
    raw = extend(run.laid_out(rows, parents), run.inc, run.graph.forest, small=run.small, dealt=dealt)
    raw = raw if dealt else raw.persist(StorageLevel.MEMORY_AND_DISK)
    try:
        found = run.registered(raw)
        at = run.timed("extend", at)
        with run.lock:
            seen = set(run.seen) if run.dedup == "global" else None
        children = accepted_children(found, {p.pid: p for p in parents}, run.dedup, run.budget, run.max_vertices, seen)
        if not children.patterns:
            return [], None
        at = run.timed("canonical", at)
        made = materialize(raw, children)
        made = made if dealt else written(made, "embeddings")
    finally:
        if not dealt:
            raw.unpersist()
    at = run.timed("materialize", at)
    if run.budget.max_rows_per_level is not None and made.count() > run.budget.max_rows_per_level:
        raise BudgetExceeded(f"more than {run.budget.max_rows_per_level} embeddings in one step")
    told = lambda rows, some, kind, bounds: {r.pid: r for r in support(rows, list(some.values()), kind, bounds, run.budget, run.graph.copies, run.local).collect()}
    able = children.patterns
    if dealt and run.kind != "upper":  # no measure exceeds the bounds, which take one pass: only patterns that they leave open are measured
        high = told(made, able, "upper", ("budget", "image"))
        able = {pid: p for pid, p in able.items() if high[pid].high >= run.min_freq}
        made = materialize(raw, children.only(list(able.values()))) if able else made
    measured = told(made, able, run.kind, run.bounds) if able else {}
    at = run.timed("support", at)
    survivors = []
    for pid, p in able.items():
        m = measured[pid]
        value = m.high if run.kind == "upper" else m.low
        if value >= run.min_freq or run.kind == "exact" and m.high >= run.min_freq:
            survivors.append(Pattern(p.code, p.parent, m.n_emb, value, m.low, m.high))
    with run.lock:
        for p in survivors:
            if run.codes.setdefault(p.pid, p.code) != p.code:
                raise RuntimeError("two codes share an id")
        if run.dedup == "global":
            survivors = [p for p in survivors if p.pid not in run.seen]
            run.seen.update(p.pid for p in survivors)
        run.patterns += survivors
    if not survivors:
        dropped(made)
        return [], None
    if dealt:
        live = bucketed(materialize(raw, children.only(survivors)), "embeddings", "comp", run.parts)
        run.timed("write", at)
    else:
        live = _only(made, survivors) if len(survivors) < len(children.patterns) else made
    if run.keep:
        with run.lock:
            run.kept.append(live)
    return survivors, live


def _settings(run: _Run) -> str:
    return f"min_freq={run.min_freq} support={run.kind} bounds={','.join(run.bounds)} dedup={run.dedup} max_vertices={run.max_vertices}"


def _kept_size(run: _Run, spark: SparkSession, folder: str, level: list[Pattern], rows: DataFrame | None) -> None:
    """Write the embeddings of a finished size, then its patterns: a size counts once its patterns are there."""
    size = level[0].k if level else max(p.k for p in run.patterns) + 1
    empty = spark.createDataFrame([], EMBEDDINGS)
    (empty if rows is None else rows).write.mode("overwrite").parquet(f"{folder}/embeddings-{size}")
    told = [(code_text(p.code), p.parent, p.n_emb, p.support, p.low, p.high, _settings(run)) for p in level]
    spark.createDataFrame(told or [(None, None, None, None, None, None, _settings(run))], KEPT).coalesce(1).write.mode("overwrite").parquet(f"{folder}/patterns-{size}")


KEPT = "code string, parent bigint, n_emb bigint, support bigint, low bigint, high bigint, settings string"


def _resumed(run: _Run, spark: SparkSession, folder: str, level: list[Pattern], rows: DataFrame) -> tuple[list[Pattern], DataFrame | None]:
    """The last finished size in the folder and all patterns before it, or the given first size."""
    path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path
    files = path(folder).getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    size = 2
    while files.exists(path(f"{folder}/patterns-{size}/_SUCCESS")):
        kept = spark.read.schema(KEPT).parquet(f"{folder}/patterns-{size}").collect()
        if {r.settings for r in kept} != {_settings(run)}:
            raise ValueError(f"{folder} holds a run with {kept[0].settings}")
        level = [Pattern(code_from_text(r.code), r.parent, r.n_emb, r.support, r.low, r.high) for r in kept if r.code is not None]
        run.patterns += level
        run.seen.update(p.pid for p in level)
        rows = spark.read.schema(EMBEDDINGS).parquet(f"{folder}/embeddings-{size}")
        size += 1
        if not level:
            return [], None
    return level, rows


def _one_by_one(run: _Run, items: list[tuple[Pattern, DataFrame]]) -> list[tuple[Pattern, DataFrame]]:
    """The children of some patterns, each pattern a plan of its own: side by side (high) or in turn."""
    below: list[list[tuple[Pattern, DataFrame]]] = [[] for _ in items]

    def work(k: int) -> list:
        made, at = _expand(run, [items[k][0]], _only(items[k][1], [items[k][0]]))
        below[k] = [(p, at) for p in sorted(made, key=lambda p: p.pid)]
        return []

    schedule.run(run.inc.sparkSession, list(range(len(items))), work, "queue" if run.policy.high else "serial", run.policy.workers)
    return [x for some in below for x in some]


#: Pattern ids up to which rows are chosen by a list in the plan; beyond it by a join.
LISTED = 200


def _only(rows: DataFrame, patterns: list[Pattern]) -> DataFrame:
    if len(patterns) <= LISTED:
        return rows.where(F.col("pid").isin([p.pid for p in patterns]))
    ids = rows.sparkSession.createDataFrame([(p.pid,) for p in patterns], "pid bigint")
    return rows.join(F.broadcast(ids) if len(patterns) <= BROADCAST_CHILDREN else ids, "pid", "left_semi").select(rows.columns)


def _dealt(graph: LabeledGraph, parts: int) -> tuple[SparkSession, LabeledGraph]:
    """The graph in a session of its own, its tables dealt by component: what stays in a component needs no shuffle.

    Edges are numbered anew from 0 in each component, in the order they had.
    """
    spark = graph.vertices.sparkSession
    settings = {"requireAllClusterKeysForCoPartition": "false", "sources__bucketing__autoBucketedScan__enabled": "false", "maxConcurrentOutputFileWriters": "2"}
    own = like(spark, **{f"spark__sql__{k}": v for k, v in settings.items()})

    def placed(df: DataFrame, label: str) -> DataFrame:
        there = bucketed(df, label, "comp", parts)
        again = own.table(there._edgemine_table)
        again._edgemine_path, again._edgemine_table = there._edgemine_path, there._edgemine_table
        return again

    copies = graph.copies if graph.copies is None else placed(graph.copies, "copies").hint("shuffle_hash")
    edges = placed(graph.edges, "edges")
    w = Window.partitionBy("comp")
    wide = F.when(F.count(F.lit(1)).over(w) > BITS, WIDE).otherwise(0)
    local = edges.withColumn("eid", (F.row_number().over(w.orderBy("eid")) - 1 + wide).cast("bigint"))
    local._edgemine_path, local._edgemine_table = edges._edgemine_path, edges._edgemine_table
    return own, replace(graph, vertices=placed(graph.vertices, "vertices"), edges=local, copies=copies)


def _batches(patterns: list[Pattern], limit: int) -> list[list[Pattern]]:
    """Patterns in order, as many as have ``limit`` embeddings together (one at least)."""
    out, size = [], 0
    for p in sorted(patterns, key=lambda p: p.pid):
        if not out or size + p.n_emb > limit:
            out.append([])
            size = 0
        out[-1].append(p)
        size += p.n_emb
    return out


def mine(
    graph: LabeledGraph,
    min_freq: int,
    support: str = "upper",
    order: str = "breadth",
    dedup: str = "generating_parent",
    max_edges: int | None = None,
    max_vertices: int | None = None,
    parallel: ParallelPolicy | None = None,
    budget: Budget | None = None,
    bounds: tuple[str, ...] = ("budget", "image"),
    keep_embeddings: bool = False,
    job_group: str | None = None,
    checkpoint_dir: str | None = None,
) -> MiningResult:
    """Frequent patterns of at least ``min_freq`` (>= 1) edge-disjoint embeddings.

    ``parallel`` says which levels run side by side (see :class:`ParallelPolicy`); the patterns found are the same for
    all.  ``job_group`` names the jobs that register extensions, for ``metrics.stage_profile``.
    ``checkpoint_dir`` (breadth, both levels) keeps each finished size in that folder; the same call on the same graph
    goes on from the last size there, and a call with another threshold or measure is refused.
    ``max_edges`` and ``max_vertices`` cut by size only.  An empty graph, or a threshold above every
    edge type's count, gives an empty result.  Result columns: see ``model.PATTERNS``.
    """
    if not isinstance(min_freq, int) or min_freq < 1:
        raise ValueError("min_freq is a whole number of at least 1")
    if order not in ("depth", "breadth", "frontier"):
        raise ValueError(f"order is depth, breadth or frontier, not {order}")
    if dedup not in ("generating_parent", "global"):
        raise ValueError(f"dedup is generating_parent or global, not {dedup}")
    if support not in ("greedy", "exact", "upper"):
        raise ValueError(f"support is greedy, exact or upper, not {support}")
    policy, budget = parallel or ParallelPolicy(), budget or Budget()
    if checkpoint_dir is not None and (order != "breadth" or not policy.whole or keep_embeddings):
        raise ValueError("checkpoint_dir goes with order breadth, both levels parallel and no kept embeddings")
    if keep_embeddings and graph.copies is not None:
        raise ValueError("keep_embeddings goes with graphs whose components stand for themselves")
    spark = graph.vertices.sparkSession
    began = time.perf_counter()
    sizes = graph.edges.groupBy("comp").agg(F.count(F.lit(1)).alias("n")).agg(F.max("n").alias("most"), F.sum("n").alias("n")).first()
    parts = None
    if policy.whole and order == "breadth" and not keep_embeddings and checkpoint_dir is None and sizes.n and sizes.most <= DEALT_COMPONENT:
        parts = max(spark.sparkContext.defaultParallelism, sizes.n // DEALT_PART)
        given, (spark, graph) = graph, _dealt(graph, parts)
        settle(spark)
        labelled = bucketed(prune_edges(labelled_edges(graph), min_freq, graph.copies), "labelled-edges", "comp", parts)
        dropped(graph.vertices)
        dropped(graph.edges)
        graph = replace(graph, vertices=given.vertices, edges=given.edges)
        inc = incidence(graph, labelled)
    else:
        labelled = written(prune_edges(labelled_edges(graph), min_freq, graph.copies), "labelled-edges")
        inc = written(incidence(graph, labelled), "incidence")
    tasks = policy.tasks if policy.low else 1
    if tasks is not None:
        inc = reread(inc, like(spark, spark__sql__shuffle__partitions=tasks, spark__sql__adaptive__coalescePartitions__enabled=False))
    small = not policy.whole and inc.count() <= BROADCAST_INCIDENCE
    read = time.perf_counter() - began
    run = _Run(graph, inc, min_freq, support, bounds, dedup, max_edges, max_vertices, policy, budget, keep_embeddings, small, job_group, parts, sizes.most if parts is not None else None)
    first = seeds(labelled, min_freq, graph.copies)
    run.patterns += first
    run.seen.update(p.pid for p in first)
    if first:
        rows = seed_embeddings(spark, labelled, first)
        rows = written(rows, "embeddings") if parts is None else bucketed(rows, "embeddings", "comp", parts)
        rows = reread(rows, inc.sparkSession) if tasks is not None else rows
        if keep_embeddings:
            run.kept.append(rows)
        if order == "depth":

            def work(item):
                made, at = _expand(run, [item[0]], _only(item[1], [item[0]]))
                return [(p, at) for p in sorted(made, key=lambda p: p.pid)]

            how = policy.schedule if policy.high else "serial"
            schedule.run(inc.sparkSession, [(p, rows) for p in sorted(first, key=lambda p: p.pid)], work, how, policy.workers, policy.queues)
        elif not policy.whole:
            items = [(p, rows) for p in sorted(first, key=lambda p: p.pid)]
            batches = [items] if order == "breadth" else [[x for x in items if x[0] in set(b)] for b in reversed(_batches(first, budget.frontier_rows))]
            while batches:
                if below := _one_by_one(run, batches.pop()):
                    split = [[p for p, _ in below]] if order == "breadth" else _batches([p for p, _ in below], budget.frontier_rows)
                    batches += [[x for x in below if x[0] in set(b)] for b in reversed(split)]
        elif order == "breadth":
            level, at = first, rows
            if checkpoint_dir is not None:
                level, at = _resumed(run, spark, checkpoint_dir, level, at)
            while level and at is not None and not (max_edges is not None and level[0].k >= max_edges):
                last, (level, at) = at, _expand(run, level, at)
                if parts is not None:
                    dropped(last)
                    settle(spark)
                if checkpoint_dir is not None:
                    _kept_size(run, spark, checkpoint_dir, level, at)
        else:
            # many small steps meet the same incidence: dealt by vertex once, so that only a step's embeddings are shuffled
            parts = max(2 * spark.sparkContext.defaultParallelism, inc.count() // PLACED)
            run.inc = inc.repartition(parts, "comp", "vid").sortWithinPartitions("comp", "vid").persist(StorageLevel.MEMORY_AND_DISK)

            def batch(item):
                level, at = _expand(run, *item)
                return [(b, _only(at, b)) for b in reversed(_batches(level, budget.frontier_rows))] if level else []

            try:
                schedule.run(spark, [(b, _only(rows, b)) for b in reversed(_batches(first, budget.frontier_rows))], batch, "stack", policy.workers)
            finally:
                run.inc.unpersist()
    total = time.perf_counter() - began
    patterns = tables_of(spark, sorted(run.patterns, key=lambda p: (p.k, p.code)))
    per_size = Counter(p.k for p in run.patterns)
    counters = {"patterns_by_size": dict(per_size), "n_maps": sum(p.n_emb for p in run.patterns)}
    result = MiningResult(patterns, counters, {"t_read": read, "t_total": total, **{f"t_{k}": v for k, v in run.phases.items()}})
    if keep_embeddings:
        empty = spark.createDataFrame([], EMBEDDINGS)
        result.levels["embeddings"] = empty if not run.kept else _union(run.kept)
    return result


def _union(frames: list[DataFrame]) -> DataFrame:
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out


def live_edges(result: MiningResult) -> DataFrame:
    """``(k, live_edges)``: distinct edges of G in an embedding of a frequent pattern of each size (needs kept embeddings)."""
    rows = result.levels["embeddings"].select(F.size("emap").alias("k"), F.explode("emap").alias("eid"))
    return rows.groupBy("k").agg(F.count_distinct("eid").alias("live_edges"))
