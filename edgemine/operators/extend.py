"""Growing embeddings by one edge, set at a time.

All rows of one component stay together, a candidate is named by a small descriptor
(pattern, position, position or new, labels), and only distinct descriptors leave the
cluster: canonical codes are computed per descriptor, never per embedding.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from edgemine.functions.canonical import Canonical, Code, canonicalize, code_text, is_generating_parent, last_edges, pattern_id
from edgemine.model import EMBEDDINGS, Budget, BudgetExceeded, assert_schema

KEY = ["pid", "from_pos", "to_pos", "elabel", "nlabel"]
#: Child dictionaries up to this many rows are broadcast.
BROADCAST_CHILDREN = 200_000


@dataclass(frozen=True)
class Pattern:
    code: Code
    parent: int | None = None
    n_emb: int = 0
    support: int = 0
    low: int = 0
    high: int = 0

    @property
    def pid(self) -> int:
        return pattern_id(self.code)

    @property
    def k(self) -> int:
        return len(self.code)


def seeds(edges: DataFrame, min_freq: int, copies: DataFrame | None = None) -> list[Pattern]:
    """One-edge patterns of sufficient support (a small table: one row an edge type)."""
    from edgemine.operators.prepare import seed_patterns

    return [Pattern(((0, 1, r.la, r.le, r.lb),), None, r.support, r.support, r.support, r.support) for r in seed_patterns(edges, min_freq, copies).collect()]


def seed_embeddings(spark: SparkSession, edges: DataFrame, patterns: list[Pattern]) -> DataFrame:
    """One row an edge: equal end labels give one embedding, since its edge set is one."""
    rows = [(p.pid, *p.code[0][2:]) for p in patterns]
    kinds = spark.createDataFrame(rows, "pid bigint, la int, le int, lb int")
    kinds = F.broadcast(kinds) if len(rows) <= BROADCAST_CHILDREN else kinds
    swap = F.col("slabel") > F.col("dlabel")
    typed = edges.select("comp", "eid", "src", "dst", F.col("elabel").alias("le"), F.least("slabel", "dlabel").alias("la"), F.greatest("slabel", "dlabel").alias("lb"), swap.alias("swap"))
    ends = F.when(F.col("swap"), F.array("dst", "src")).otherwise(F.array("src", "dst"))
    return assert_schema(typed.join(kinds, ["la", "le", "lb"]).select("pid", "comp", F.array("eid").alias("emap"), ends.alias("vmap")), EMBEDDINGS)


def extend(embeddings: DataFrame, inc: DataFrame, forest: bool = False, kind: str = "both", small: bool = False, dealt: bool = False) -> DataFrame:
    """Every way to add one edge: closing (both ends known) or growing (a new vertex).

    ``small``: the incidence has a checked size and is broadcast.  ``dealt``: both sides are dealt by component, each part of a checked size.
    """
    inc = F.broadcast(inc) if small else inc.hint("shuffle_hash") if dealt else inc
    at = embeddings.select("pid", "comp", "emap", "vmap", F.posexplode("vmap").alias("p", "vid"))
    met = at.join(inc, ["comp", "vid"]).where(~F.array_contains("emap", F.col("eid")))
    raw = met.select("pid", "comp", "emap", "vmap", "eid", "nbr", "elabel", "nlabel", (F.col("p") + 1).alias("from_pos"), F.array_position("vmap", F.col("nbr")).cast("int").alias("to_pos"))
    if forest or kind == "grow":
        return raw.where("to_pos = 0")
    if kind == "close":
        return raw.where("to_pos > from_pos")
    return raw.where("to_pos = 0 or to_pos > from_pos")


def register_extensions(raw: DataFrame) -> DataFrame:
    """Distinct candidates with their counts: partial aggregates in the tasks, merged by descriptor."""
    return raw.groupBy(*KEY).agg(F.count(F.lit(1)).alias("n"))


@dataclass
class Children:
    """Accepted patterns and the dictionary rows that lead to them; ``single`` if each comes from its generating parent alone."""

    patterns: dict[int, Pattern]
    rows: list[tuple]
    single: bool = False

    def only(self, patterns: list[Pattern]) -> Children:
        kept = {p.pid: p for p in patterns}
        return Children(kept, [r for r in self.rows if r[5] in kept], self.single)


def accepted_children(found: list, parents: dict[int, Pattern], dedup: str, budget: Budget, max_vertices: int | None = None, seen: set[int] | None = None) -> Children:
    """Candidates that survive the redundancy test, as dictionary rows.

    ``generating_parent`` accepts a child only from the parent its code names; ``global`` accepts it from
    whichever parents reach it (duplicates collapse with the embeddings).
    """
    if len(found) > budget.max_descriptors:
        raise BudgetExceeded(f"{len(found)} candidate descriptors")
    out = Children({}, [], dedup == "generating_parent")
    for r in found:
        parent = parents[r.pid]
        child: Canonical = canonicalize(parent.code, r.from_pos, r.to_pos, r.elabel, r.nlabel)
        if max_vertices is not None and len(child.vertices) > max_vertices:
            continue
        if dedup == "generating_parent" and not is_generating_parent(parent.code, child.code):
            continue
        pid = pattern_id(child.code)
        if seen is not None and pid in seen:
            continue
        if (known := out.patterns.get(pid)) is not None and known.code != child.code:
            raise RuntimeError("two codes share an id")
        out.patterns.setdefault(pid, Pattern(child.code, r.pid))
        out.rows.append((r.pid, r.from_pos, r.to_pos, r.elabel, r.nlabel, pid, list(child.vertices), list(child.edges), _rivals(child) if out.single else []))
    return out


def _rivals(child: Canonical) -> list[bool]:
    """For each edge of the parent, whether the child's embedding can have got it last."""
    last = {child.edges[q] for q in last_edges(child.code)}
    return [e in last for e in range(len(child.edges) - 1)]


def materialize(raw: DataFrame, children: Children) -> DataFrame:
    """Embeddings of the accepted children, one row an edge set whichever way it was reached.

    A child's edge set is reached once for each edge without which it is an embedding of the generating parent, all of
    whose embeddings are there.  The way that adds the greatest of these edges is taken: a test on the row itself, without a
    shuffle.  Children that come from several parents are told apart by their edge sets instead.
    """
    spark = raw.sparkSession
    table = spark.createDataFrame(children.rows, "pid bigint, from_pos int, to_pos int, elabel int, nlabel int, child bigint, perm array<int>, eperm array<int>, rivals array<boolean>")
    if len(children.rows) <= BROADCAST_CHILDREN:
        table = F.broadcast(table)
    met = raw.join(table, KEY)
    k, most = max(len(r[7]) for r in children.rows), max(len(r[6]) for r in children.rows)
    if children.single:
        for i in range(k - 1):
            met = met.where(~F.get("rivals", F.lit(i)) | (F.get("emap", F.lit(i)) < F.col("eid")))
    # written out position by position, which stays in generated code where a lambda would not
    edges = F.array(*(F.coalesce(F.get("emap", F.get("eperm", F.lit(i))), F.col("eid")) for i in range(k)))
    ends = F.slice(F.array(*(F.coalesce(F.get("vmap", F.get("perm", F.lit(i))), F.col("nbr")) for i in range(most))), F.lit(1), F.size("perm"))
    rows = met.select(F.col("child").alias("pid"), "comp", edges.alias("emap"), ends.alias("vmap"))
    if not children.single:
        one = rows.groupBy("pid", "comp", F.array_sort("emap").alias("eids")).agg(F.min(F.struct("emap", "vmap")).alias("m"))
        rows = one.select("pid", "comp", F.col("m.emap").alias("emap"), F.col("m.vmap").alias("vmap"))
    return assert_schema(rows, EMBEDDINGS)


def tables_of(spark: SparkSession, patterns: list[Pattern]) -> DataFrame:
    rows = [(p.pid, p.k, code_text(p.code), p.parent, p.n_emb, p.support, p.low, p.high) for p in patterns]
    from edgemine.model import PATTERNS

    return spark.createDataFrame(rows, PATTERNS)
