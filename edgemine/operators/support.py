"""Support: how many pairwise edge-disjoint embeddings a pattern has.

Upper bounds are plain aggregates over (pattern, component); greedy, exact, matching and
cover look at one (pattern, component) group at a time, and groups beyond the budget go to
a distributed rounds algorithm (greedy) or are given as an interval (exact).
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from edgemine.functions.independent import measured
from edgemine.model import Budget, BudgetExceeded
from edgemine.functions.canonical import orbits
from edgemine.operators.extend import BROADCAST_CHILDREN, Pattern
from edgemine.operators.overlap import numbered, overlap_components, overlap_degree, overlap_incidence
from edgemine.operators.prepare import multiplied
from edgemine.session import written

PLAIN = ("count", "budget", "image")
BOUNDS = (*PLAIN, "matching", "degree", "cover")


#: Edges of a component that fit the bits of one number, and of a pattern up to which its edges are told by bits.
BITS, BIT_EDGES = 64, 16
#: Added to the edge numbers of components with more edges than bits.
WIDE = 1 << 15


def _bit_bounds(embeddings: DataFrame, patterns: list[Pattern]) -> DataFrame:
    """:func:`plain_bounds` where edges are numbered from 0 in their component, :data:`BITS` at most: sets of edges are bits, one row an embedding."""
    most = max(p.k for p in patterns)
    kinds = _kinds(embeddings.sparkSession, patterns)
    masks = embeddings.select("pid", "comp", *(F.call_function("shiftleft", F.lit(1).cast("bigint"), F.get("emap", F.lit(i)).cast("int")).alias(f"b{i}") for i in range(most)))
    per = masks.groupBy("pid", "comp").agg(F.count(F.lit(1)).alias("count"), *(F.coalesce(F.bit_or(f"b{i}"), F.lit(0)).alias(f"b{i}") for i in range(most))).join(kinds, "pid")

    def joined(columns: list[Column]) -> Column:
        out = columns[0]
        for c in columns[1:]:
            out = out.bitwiseOR(c)
        return F.bit_count(out)

    covered = joined([F.col(f"b{i}") for i in range(most)])
    images = [F.floor(joined([F.when(F.get("of", F.lit(i)) == j, F.col(f"b{i}")).otherwise(F.lit(0)) for i in range(most)]) / F.get("sizes", F.lit(j))) for j in range(most)]
    image = F.least(*images, F.col("count")) if len(images) > 1 else images[0]
    return per.select("pid", "comp", "count", F.floor(covered / F.size("of")).cast("bigint").alias("budget"), image.cast("bigint").alias("image"))


def _kinds(spark, patterns: list[Pattern]) -> DataFrame:
    """``(pid, of, sizes)``: the orbit of each edge of a pattern, and the edges of each orbit."""
    rows = []
    for p in patterns:
        o = orbits(p.code)
        names = sorted(set(o))
        rows.append((p.pid, [names.index(x) for x in o], [o.count(x) for x in names]))
    kinds = spark.createDataFrame(rows, "pid bigint, of array<int>, sizes array<int>")
    return F.broadcast(kinds) if len(rows) <= BROADCAST_CHILDREN else kinds


def plain_bounds(embeddings: DataFrame, patterns: list[Pattern], local: int | None = None) -> DataFrame:
    """``(pid, comp, count, budget, image)`` from k rows an embedding, each edge of a group counted once for all bounds.

    ``local``: edges are numbered from 0 in their component, the largest has that many (:data:`WIDE` is added in those beyond :data:`BITS`).
    """
    if local is not None and max(p.k for p in patterns) <= BIT_EDGES:
        if local <= BITS:
            return _bit_bounds(embeddings, patterns)
        wide = F.get("emap", F.lit(0)) >= WIDE
        return _bit_bounds(embeddings.where(~wide), patterns).unionByName(plain_bounds(embeddings.where(wide), patterns))
    kinds = _kinds(embeddings.sparkSession, patterns)
    used = embeddings.join(kinds.select("pid", "of"), "pid").select("pid", "comp", F.posexplode(F.arrays_zip("emap", "of")).alias("q", "e"))
    used = used.select("pid", "comp", F.col("e.emap").alias("eid"), F.col("e.of").alias("orbit"), "q")
    per = used.groupBy("pid", "comp", "eid").agg(F.bit_or(F.expr("shiftleft(1L, orbit)")).alias("orbits"), F.count_if(F.col("q") == 0).alias("first"))
    most = max((len(set(orbits(p.code))) for p in patterns), default=0)
    images = [F.sum(F.getbit("orbits", F.lit(i)).cast("bigint")).alias(f"i{i}") for i in range(most)]
    whole = per.groupBy("pid", "comp").agg(F.count(F.lit(1)).alias("covered"), F.sum("first").alias("count"), *images).join(kinds, "pid")
    filled = F.zip_with(F.slice(F.array(*(F.col(f"i{i}") for i in range(most))), 1, F.size("sizes")), "sizes", lambda n, size: F.floor(n / size)) if most else F.array()
    return whole.select("pid", "comp", "count", F.expr("covered div size(of)").alias("budget"), F.array_min(filled).cast("bigint").alias("image"))


def _by_group(embeddings: DataFrame, kind: str, budget: Budget) -> DataFrame:
    """``(pid, comp, n, low, high)`` of every group, each within the budget."""
    nodes, most = budget.node_budget, budget.max_group_rows

    @F.pandas_udf("low bigint, high bigint")
    def measure(groups: pd.Series) -> pd.DataFrame:
        return pd.DataFrame([measured(list(g), kind, nodes) for g in groups], columns=["low", "high"])

    groups = embeddings.groupBy("pid", "comp").agg(F.collect_list("emap").alias("g"), F.count(F.lit(1)).alias("n"))
    groups = groups.withColumn("g", F.when(F.col("n") > most, F.raise_error(F.lit("a group exceeds the budget"))).otherwise(F.col("g")))
    single = groups.where("n = 1").select("pid", "comp", "n", F.lit(1).cast("bigint").alias("low"), F.lit(1).cast("bigint").alias("high"))
    more = groups.where("n > 1").withColumn("m", measure("g")).select("pid", "comp", "n", "m.low", "m.high")
    return single.unionByName(more)


def _by_shape(embeddings: DataFrame, kind: str, budget: Budget, copies: DataFrame | None) -> DataFrame:
    """``(pid, n_emb, low, high)`` summed over groups, each within the budget: groups that overlap in the same way are measured once.

    A shape is a group's sorted edge sets with the edges numbered in their order, which is all that greedy and exact look at.
    """
    nodes = budget.node_budget

    @F.pandas_udf("low bigint, high bigint")
    def measure(shapes: pd.Series, sizes: pd.Series) -> pd.DataFrame:
        return pd.DataFrame([measured([s[i : i + k] for i in range(0, len(s), k)], kind, nodes) for s, k in zip(map(list, shapes), sizes)], columns=["low", "high"])

    groups = embeddings.groupBy("pid", "comp").agg(F.sort_array(F.collect_list(F.sort_array("emap"))).alias("g"))
    groups = groups.select("pid", "comp", F.size(F.get("g", F.lit(0))).alias("k"), F.flatten("g").alias("g"))
    groups = groups.withColumn("edges", F.sort_array(F.array_distinct("g")))
    shape = F.transform("g", lambda e: F.array_position("edges", e).cast("int"))
    each = multiplied(groups.select("pid", "comp", "k", shape.alias("shape"), F.lit(1).cast("bigint").alias("times")), copies, "times")
    each = each.groupBy("pid", "k", "shape").agg(F.sum("times").alias("times"))
    shapes = each.groupBy("k", "shape").agg(F.collect_list(F.struct("pid", "times")).alias("of")).withColumn("m", measure("shape", "k"))
    rows = shapes.select((F.size("shape") / F.col("k")).cast("bigint").alias("n"), "m.low", "m.high", F.explode("of").alias("p"))
    total = lambda c: F.sum(F.col(c) * F.col("p.times"))
    return rows.groupBy(F.col("p.pid").alias("pid")).agg(total("n").alias("n_emb"), total("low").alias("low"), total("high").alias("high"))


def greedy_rounds(embeddings: DataFrame, seed: int = 7, max_rounds: int = 60) -> DataFrame:
    """Chosen embeddings ``(pid, comp, emb)`` of groups of any size.

    In each round an embedding enters if its (number of overlaps, hash) is least on every one of its edges;
    it and what overlaps it leave.  Deterministic for a seed; the result is a maximal set.
    """
    left = written(overlap_incidence(embeddings), "overlap")
    chosen = None
    for _ in range(max_rounds):
        if left.isEmpty():
            break
        share = left.withColumn("m", F.count(F.lit(1)).over(Window.partitionBy("pid", "comp", "eid")))
        degree = share.groupBy("pid", "comp", "emb").agg(F.sum("m").alias("d"), F.count(F.lit(1)).alias("k"), F.collect_list("eid").alias("eids"))
        rank = degree.select("pid", "comp", "emb", "k", F.explode("eids").alias("eid"), F.struct("d", F.xxhash64("emb", F.lit(seed)), "emb").alias("rank"))
        first = rank.withColumn("least", F.min("rank").over(Window.partitionBy("pid", "comp", "eid")))
        winners = first.groupBy("pid", "comp", "emb", "k").agg(F.count_if(F.col("rank") == F.col("least")).alias("won")).where("won = k").select("pid", "comp", "emb")
        winners = written(winners, "winners")
        chosen = winners if chosen is None else chosen.unionByName(winners)
        taken = left.join(winners, ["pid", "comp", "emb"], "left_semi").select("pid", "comp", "eid")
        gone = left.join(taken, ["pid", "comp", "eid"], "left_semi").select("pid", "comp", "emb").distinct()
        left = written(left.join(gone, ["pid", "comp", "emb"], "left_anti"), "overlap")
    else:
        raise BudgetExceeded(f"greedy rounds did not end in {max_rounds} rounds")
    if chosen is None:
        return left.select("pid", "comp", "emb")
    return chosen


def _split(embeddings: DataFrame, budget: Budget) -> tuple[DataFrame, DataFrame | None]:
    """Embeddings of groups within the budget, and of those beyond it (None if there are none)."""
    sizes = embeddings.groupBy("pid", "comp").agg(F.count(F.lit(1)).alias("n"))
    giant = written(sizes.where(F.col("n") > budget.max_group_rows).select("pid", "comp"), "giant-groups")
    if giant.isEmpty():
        return embeddings, None
    return embeddings.join(giant, ["pid", "comp"], "left_anti"), embeddings.join(giant, ["pid", "comp"], "left_semi")


def _by_part(giant: DataFrame, patterns: list[Pattern], budget: Budget) -> DataFrame:
    """Exact support of giant groups by their overlap components, over which it adds up; only a giant component is an interval."""
    parts = overlap_components(giant)
    rows = written(numbered(giant).join(parts, ["pid", "comp", "emb"]).withColumnRenamed("comp", "whole").withColumnRenamed("part", "comp"), "parts")
    small, left = _split(rows, budget)
    out = _by_group(small, "exact", budget)
    if left is not None:
        chosen = greedy_rounds(left).groupBy("pid", "comp").agg(F.count(F.lit(1)).alias("low"))
        high = plain_bounds(left, patterns).select("pid", "comp", F.col("count").alias("n"), F.least("count", "budget", "image").cast("bigint").alias("high"))
        out = out.unionByName(high.join(chosen, ["pid", "comp"]).select("pid", "comp", "n", "low", "high"))
    met = out.join(rows.select("pid", "comp", "whole").distinct(), ["pid", "comp"])
    return met.groupBy("pid", F.col("whole").alias("comp")).agg(F.sum("n").alias("n"), F.sum("low").alias("low"), F.sum("high").alias("high"))


def settled() -> Column:
    """The exact support; an interval raises instead of passing for a number."""
    return F.when(F.col("low") == F.col("high"), F.col("low")).otherwise(F.raise_error(F.lit("exact support is only known as an interval")).cast("bigint"))


def support_by_group(embeddings: DataFrame, patterns: list[Pattern], kind: str = "upper", bounds: tuple[str, ...] = ("budget", "image"), budget: Budget | None = None, local: int | None = None) -> DataFrame:
    """``(pid, comp, n, low, high)``: the measure of each pattern in each component of G."""
    budget = budget or Budget()
    if kind == "upper":
        if not bounds or set(bounds) - set(BOUNDS):
            raise ValueError(f"bounds are some of {BOUNDS}")
        out = plain_bounds(embeddings, patterns, local)
        wanted = [F.col(b) for b in bounds if b in PLAIN]
        for b in bounds:
            if b == "degree":
                out = out.join(overlap_degree(embeddings).select("pid", "comp", F.col("bound").alias(b)), ["pid", "comp"])
            elif b not in PLAIN:
                out = out.join(_by_group(embeddings, b, budget).select("pid", "comp", F.col("high").alias(b)), ["pid", "comp"])
            if b not in PLAIN:
                wanted.append(F.col(b))
        value = F.least(F.col("count"), *wanted).cast("bigint")
        return out.select("pid", "comp", F.col("count").alias("n"), value.alias("low"), value.alias("high"))
    if kind not in ("greedy", "exact"):
        raise ValueError(f"support is upper, greedy or exact, not {kind}")
    small, giant = _split(embeddings, budget)
    out = _by_group(small, kind, budget)
    return out if giant is None else out.unionByName(_of_giants(giant, patterns, kind, budget))


def _of_giants(giant: DataFrame, patterns: list[Pattern], kind: str, budget: Budget) -> DataFrame:
    """``(pid, comp, n, low, high)`` of groups beyond the budget."""
    if kind == "exact":
        return _by_part(giant, patterns, budget)
    chosen = greedy_rounds(giant).groupBy("pid", "comp").agg(F.count(F.lit(1)).alias("low"))
    high = plain_bounds(giant, patterns).select("pid", "comp", F.col("count").alias("n"), F.least("count", "budget", "image").cast("bigint").alias("high"))
    return high.join(chosen, ["pid", "comp"]).select("pid", "comp", "n", "low", F.col("low").alias("high"))


def support(embeddings: DataFrame, patterns: list[Pattern], kind: str = "upper", bounds: tuple[str, ...] = ("budget", "image"), budget: Budget | None = None, copies: DataFrame | None = None, local: int | None = None) -> DataFrame:
    """``(pid, n_emb, low, high)`` summed over components, each as often as ``copies`` says; ``local``: see :func:`plain_bounds`."""
    def summed(groups: DataFrame) -> DataFrame:
        per = multiplied(groups, copies, "n", "low", "high")
        return per.groupBy("pid").agg(F.sum("n").alias("n_emb"), F.sum("low").alias("low"), F.sum("high").alias("high"))

    if kind not in ("greedy", "exact"):
        return summed(support_by_group(embeddings, patterns, kind, bounds, budget, local))
    budget = budget or Budget()
    small, giant = _split(embeddings, budget)
    out = _by_shape(small, kind, budget, copies)
    if giant is None:
        return out
    if local is not None:  # what follows takes an edge number for one edge of the whole graph
        giant = giant.withColumn("emap", F.transform("emap", lambda e: F.xxhash64("comp", e)))
    both = out.unionByName(summed(_of_giants(giant, patterns, kind, budget)))
    return both.groupBy("pid").agg(F.sum("n_emb").alias("n_emb"), F.sum("low").alias("low"), F.sum("high").alias("high"))


def decide(embeddings: DataFrame, patterns: list[Pattern], min_freq: int, budget: Budget | None = None) -> DataFrame:
    """``(pid, frequent, decided_by)``: the cheapest measure that settles exact support >= min_freq."""
    upper = support(embeddings, patterns, "upper", budget=budget).select("pid", F.col("high").alias("upper"))
    open_ = upper.where(F.col("upper") >= min_freq).select("pid")
    low = support(embeddings.join(open_, "pid", "left_semi"), patterns, "greedy", budget=budget).select("pid", F.col("low").alias("greedy"))
    undecided = written(low.where(F.col("greedy") < min_freq).select("pid"), "undecided")
    exact = support(embeddings.join(undecided, "pid", "left_semi"), patterns, "exact", budget=budget).select("pid", F.col("low").alias("exact_low"), F.col("high").alias("exact_high"))
    met = upper.join(low, "pid", "left").join(exact, "pid", "left")
    by = F.when(F.col("upper") < min_freq, "upper").when(F.col("greedy") >= min_freq, "greedy").otherwise("exact")
    frequent = F.when(F.col("upper") < min_freq, False).when(F.col("greedy") >= min_freq, True).when(F.col("exact_low") >= min_freq, True).when(F.col("exact_high") < min_freq, False)
    return met.select("pid", frequent.alias("frequent"), by.alias("decided_by"))


def chosen_embeddings(embeddings: DataFrame, seed: int = 7) -> DataFrame:
    """A maximal edge-disjoint set of embeddings of each pattern."""
    return numbered(embeddings).join(greedy_rounds(embeddings, seed), ["pid", "comp", "emb"], "left_semi")
