"""Data model: labelled graphs, patterns, budgets and parallel policies."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

VERTICES = "vid bigint, vlabel int, comp bigint"
EDGES = "eid bigint, src bigint, dst bigint, elabel int, comp bigint"
LABELS = "kind string, label int, name string"
INCIDENCE = "comp bigint, vid bigint, nbr bigint, eid bigint, elabel int, nlabel int"
EMBEDDINGS = "pid bigint, comp bigint, emap array<bigint>, vmap array<bigint>"
DESCRIPTORS = "pid bigint, from_pos int, to_pos int, elabel int, nlabel int, n bigint"
PATTERNS = "pid bigint, k int, code string, parent_pid bigint, n_emb bigint, support bigint, support_lo bigint, support_hi bigint"


class BudgetExceeded(RuntimeError):
    """A stated limit was reached; nothing was cut off silently."""


def assert_schema(df: DataFrame, ddl: str) -> DataFrame:
    """Fail at a module border if column names or types differ (nullability aside)."""
    want = [tuple(part.split(" ", 1)) for part in ddl.replace(", ", ",").split(",")]
    have = list(df.dtypes)
    if have != want:
        raise TypeError(f"expected {want}, got {have}")
    return df


@dataclass(frozen=True)
class LabeledGraph:
    """One undirected simple graph with labels on vertices and edges, as relations.

    ``comp`` is the connected component; an embedding never leaves its own.
    ``forest`` (no cycles) lets the miner skip closing edges.
    ``copies`` (comp, copies): how many equal components a component stands for; without it each stands for itself.
    """

    vertices: DataFrame
    edges: DataFrame
    labels: DataFrame
    forest: bool = False
    copies: DataFrame | None = None

    def checked(self) -> LabeledGraph:
        assert_schema(self.vertices, VERTICES)
        assert_schema(self.edges, EDGES)
        assert_schema(self.labels, LABELS)
        return self

    def names(self) -> dict[str, dict[int, str]]:
        """Label names by kind; the dictionary is small by nature (one row a label)."""
        out: dict[str, dict[int, str]] = {"v": {}, "e": {}}
        for r in self.labels.collect():
            out[r.kind][r.label] = r.name
        return out

    def with_edges(self, edges: DataFrame) -> LabeledGraph:
        return replace(self, edges=edges)


@dataclass(frozen=True)
class Budget:
    """Limits that fail loudly."""

    max_rows_per_level: int | None = None
    max_group_rows: int = 20_000  # rows that one task takes of a (pattern, component) group; larger ones are split by overlap
    node_budget: int = 200_000
    frontier_rows: int = 5_000_000
    max_descriptors: int = 2_000_000


@dataclass(frozen=True)
class ParallelPolicy:
    """Which levels run in parallel, and how patterns reach the workers.

    high: patterns run side by side; without it one after the other.  low: the embeddings of a step are dealt to
    tasks, each with its own partial set of extensions, merged at the end; without it a step is one task.
    workers: patterns in flight when high is on.  tasks: tasks of a step when low is on; None leaves that to the session.
    With both levels and neither ``tasks`` nor ``chunk``, a step takes all its patterns in one plan.
    schedule: serial, queue (one queue for all depths), fixed (workers held for the depth that took them),
    static (seeds dealt to workers once).  chunk: embeddings that a task of a low-level step takes together.
    """

    high: bool = True
    low: bool = True
    workers: int = 4
    schedule: str = "queue"
    queues: int = 1
    chunk: int | None = None
    tasks: int | None = None

    def __post_init__(self) -> None:
        if self.schedule not in ("serial", "queue", "fixed", "static"):
            raise ValueError(f"unknown schedule {self.schedule}")
        if min(self.workers, self.queues) < 1 or any(x is not None and x < 1 for x in (self.chunk, self.tasks)):
            raise ValueError("workers, queues, chunk and tasks are at least 1")

    @property
    def whole(self) -> bool:
        """Whether a step is one plan over all its patterns, as the session deals it."""
        return self.high and self.low and self.tasks is None and self.chunk is None


@dataclass
class MiningResult:
    patterns: DataFrame
    counters: dict = field(default_factory=dict)
    metrics: dict = field(default_factory=dict)
    levels: dict = field(default_factory=dict)

    def fingerprint(self) -> str:
        """Count of the (code, k, n_emb, support) rows and the sums of their 128 hash bits: the same in any order."""
        parts = ("code", "k", "n_emb", "support")
        total = lambda *seed: F.coalesce(F.sum(F.xxhash64(*seed, *parts).cast("decimal(38,0)")), F.lit(0))
        return "-".join(map(str, self.patterns.agg(F.count(F.lit(1)), total(), total(F.lit(1))).first()))
