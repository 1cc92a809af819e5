"""Graph preparation: simple edges, label dictionaries, incidence, statistics, components, pruning."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from edgemine.model import EDGES, INCIDENCE, LABELS, VERTICES, LabeledGraph, assert_schema
from edgemine.operators import components as stars
from edgemine.session import written

#: Label dictionaries up to this many rows are broadcast.
BROADCAST_LABELS = 200_000
MISSING = "∅"


def normalize_edges(raw: DataFrame) -> DataFrame:
    """``(eid, src, dst, name)``: undirected, no loops, one edge a pair (its least label name), numbered."""
    ends = raw.select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst"), "name").where("src <> dst")
    return numbered_edges(ends.groupBy("src", "dst").agg(F.min("name").alias("name")))


#: Ranges that edges are numbered in, and numbers set aside for each.
EDGE_RANGES, EDGE_SHIFT = 64, 40


def numbered_edges(pairs: DataFrame) -> DataFrame:
    """``(eid, src, dst, name)`` of distinct pairs: a number of its own for each, whatever the vertex ids.

    Pairs are sorted by range, numbered within it, and written at once, so that no later step can number them anew.
    """
    ranged = pairs.select("src", "dst", "name").repartitionByRange(EDGE_RANGES, "src", "dst").withColumn("part", F.spark_partition_id())
    within = F.row_number().over(Window.partitionBy("part").orderBy("src", "dst"))
    return written(ranged.select((F.shiftleft(F.col("part").cast("bigint"), EDGE_SHIFT) + within).alias("eid"), "src", "dst", "name"), "numbered-edges")


def components(vertices: DataFrame, edges: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Adds ``comp`` (the least vertex id reachable) to vertices and edges."""
    found = stars.components(edges)
    placed = vertices.join(found, vertices["vid"] == found["id"], "left").select(vertices["*"], F.coalesce("comp", "vid").alias("comp"))
    of = found.select(F.col("id").alias("src"), "comp")
    return placed, edges.join(of, "src").select("eid", "src", "dst", "name", "comp")


def present(name: Column) -> Column:
    """A label, which must not be null."""
    return F.when(name.isNull(), F.raise_error(F.lit("a label is null"))).otherwise(name)


def _null_names(df: DataFrame, null_label: str) -> DataFrame:
    if null_label == "drop":
        return df.where("name is not null")
    if null_label == "label":
        return df.withColumn("name", F.coalesce("name", F.lit(MISSING)))
    if null_label == "error":
        return df.withColumn("name", present(F.col("name")))
    raise ValueError(f"null_label is drop, label or error, not {null_label}")


def encode_labels(names: DataFrame, kind: str) -> DataFrame:
    """``(kind, label, name)``: dense numbers by sorted name, from 0."""
    distinct = names.select("name").distinct()
    return distinct.select(F.lit(kind).alias("kind"), (F.row_number().over(Window.orderBy("name")) - 1).cast("int").alias("label"), "name")


def assemble(vertices: DataFrame, edges: DataFrame, forest: bool = False, null_label: str = "error") -> LabeledGraph:
    """A graph from ``(vid, name, comp)`` and ``(eid, src, dst, name, comp)``: written once, labels numbered.

    A dropped vertex takes its edges with it.
    """
    v = _null_names(vertices, null_label)
    e = _null_names(edges, null_label)
    if null_label == "drop":
        ids = v.select("vid")
        e = e.join(ids.withColumnRenamed("vid", "src"), "src", "left_semi").join(ids.withColumnRenamed("vid", "dst"), "dst", "left_semi")
    v, e = written(v.select("vid", "name", "comp"), "vertices"), written(e.select("eid", "src", "dst", "name", "comp"), "edges")
    labels = written(encode_labels(v, "v").unionByName(encode_labels(e, "e")), "labels")
    small = labels.count() <= BROADCAST_LABELS

    def numbered(df: DataFrame, kind: str) -> DataFrame:
        own = labels.where(F.col("kind") == kind).select("name", "label")
        return df.join(F.broadcast(own) if small else own, "name")

    vertices = numbered(v, "v").select(F.col("vid").cast("bigint"), F.col("label").alias("vlabel"), F.col("comp").cast("bigint"))
    ends = (F.least("src", "dst").cast("bigint").alias("src"), F.greatest("src", "dst").cast("bigint").alias("dst"))
    edges = numbered(e, "e").select(F.col("eid").cast("bigint"), *ends, F.col("label").alias("elabel"), F.col("comp").cast("bigint"))
    return LabeledGraph(assert_schema(vertices, VERTICES), assert_schema(edges, EDGES), assert_schema(labels.select("kind", "label", "name"), LABELS), forest)


def labelled_edges(graph: LabeledGraph) -> DataFrame:
    """Edges with the labels of both ends: (eid, comp, src, dst, elabel, slabel, dlabel)."""
    v = graph.vertices
    s = v.select("comp", F.col("vid").alias("src"), F.col("vlabel").alias("slabel"))
    d = v.select("comp", F.col("vid").alias("dst"), F.col("vlabel").alias("dlabel"))
    return graph.edges.join(s, ["comp", "src"]).join(d, ["comp", "dst"]).select("eid", "comp", "src", "dst", "elabel", "slabel", "dlabel")


def incidence(graph: LabeledGraph, edges: DataFrame | None = None) -> DataFrame:
    """Both directions of every edge: two rows an edge."""
    e = labelled_edges(graph) if edges is None else edges
    ways = F.array(
        F.struct(F.col("src").alias("vid"), F.col("dst").alias("nbr"), F.col("dlabel").alias("nlabel")),
        F.struct(F.col("dst").alias("vid"), F.col("src").alias("nbr"), F.col("slabel").alias("nlabel")),
    )
    rows = e.select("comp", "eid", "elabel", F.explode(ways).alias("w"))
    return assert_schema(rows.select("comp", "w.vid", "w.nbr", "eid", "elabel", "w.nlabel"), INCIDENCE)


def graph_stats(graph: LabeledGraph) -> DataFrame:
    """One row: components with an edge, their least, greatest and mean number of edges, totals, label counts."""
    per = graph.edges.groupBy("comp").agg(F.count(F.lit(1)).alias("n"))
    sizes = per.agg(F.count(F.lit(1)).alias("n_comps"), F.min("n").alias("min_edges"), F.max("n").alias("max_edges"), F.round(F.avg("n"), 4).alias("avg_edges"), F.coalesce(F.sum("n"), F.lit(0)).alias("n_edges"))
    v = graph.vertices.agg(F.count(F.lit(1)).alias("n_vertices"), F.count_distinct("vlabel").alias("n_vlabels"))
    e = graph.edges.agg(F.count_distinct("elabel").alias("n_elabels"))
    return sizes.crossJoin(v).crossJoin(e)  # three rows of one


def edge_type(le="elabel", a="slabel", b="dlabel"):
    return F.least(a, b).alias("la"), F.col(le).alias("le"), F.greatest(a, b).alias("lb")


def multiplied(per: DataFrame, copies: DataFrame | None, *counts: str) -> DataFrame:
    """Counts of components times how many components each stands for (see ``LabeledGraph.copies``)."""
    if copies is None:
        return per
    return per.join(copies, "comp").withColumns({c: F.col(c) * F.col("copies") for c in counts}).drop("copies")


def seed_patterns(edges: DataFrame, min_freq: int, copies: DataFrame | None = None) -> DataFrame:
    """Frequent one-edge patterns: single edges never overlap, so support is their number."""
    per = multiplied(edges.groupBy("comp", *edge_type()).agg(F.count(F.lit(1)).alias("n")), copies, "n") if copies is not None else edges.select(*edge_type(), F.lit(1).alias("n"))
    return per.groupBy("la", "le", "lb").agg(F.sum("n").alias("support")).where(F.col("support") >= min_freq)


def prune_edges(edges: DataFrame, min_freq: int, copies: DataFrame | None = None) -> DataFrame:
    """Edges of frequent types only; isolated vertices go with the incidence built from them."""
    kinds = seed_patterns(edges, min_freq, copies).select("la", "le", "lb")
    la, le, lb = edge_type()
    typed = edges.withColumns({"la": la, "le": le, "lb": lb})
    return typed.join(kinds, ["la", "le", "lb"], "left_semi").select(edges.columns)
