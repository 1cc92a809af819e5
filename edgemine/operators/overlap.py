"""Overlap graphs of embeddings: pairs, compressed incidence, components."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def numbered(embeddings: DataFrame) -> DataFrame:
    """Adds ``emb``, a number of the edge set (a hash of it with its pattern)."""
    return embeddings.withColumn("emb", F.xxhash64("pid", F.array_sort("emap")))


def overlap_incidence(embeddings: DataFrame) -> DataFrame:
    """``(pid, comp, emb, eid)``: every edge of G is a clique of the overlap graph; k rows an embedding, no pairs."""
    return numbered(embeddings).select("pid", "comp", "emb", F.explode("emap").alias("eid"))


def overlap_pairs(embeddings: DataFrame, max_share: int | None = None) -> DataFrame:
    """``(pid, comp, a, b)`` with a < b: embeddings that share an edge.

    The pairs are the result; their number is the sum of C(m, 2) over edges.  ``max_share`` fails loudly beyond that many embeddings on one edge.
    """
    inc = overlap_incidence(embeddings)
    if max_share is not None:
        from pyspark.sql import Window

        m = F.count(F.lit(1)).over(Window.partitionBy("pid", "comp", "eid"))
        inc = inc.withColumn("m", m).withColumn("emb", F.when(F.col("m") > max_share, F.raise_error(F.lit("an edge lies in too many embeddings"))).otherwise(F.col("emb"))).drop("m")
    a, b = inc.withColumnRenamed("emb", "a"), inc.withColumnRenamed("emb", "b")
    return a.join(b, ["pid", "comp", "eid"]).where("a < b").select("pid", "comp", "a", "b").distinct()


def overlap_degree(embeddings: DataFrame) -> DataFrame:
    """Per pattern and component: embeddings, pairs, greatest degree and the bound n - ceil(pairs / degree)."""
    pairs = overlap_pairs(embeddings)
    ends = pairs.select("pid", "comp", F.explode(F.array("a", "b")).alias("emb"))
    degree = ends.groupBy("pid", "comp", "emb").agg(F.count(F.lit(1)).alias("d")).groupBy("pid", "comp").agg(F.max("d").alias("max_degree"), F.sum("d").alias("twice"))
    n = embeddings.groupBy("pid", "comp").agg(F.count(F.lit(1)).alias("n_emb"))
    met = n.join(degree, ["pid", "comp"], "left").fillna(0, ["max_degree", "twice"])
    bound = F.when(F.col("max_degree") > 0, F.floor(F.col("n_emb") - F.col("twice") / 2 / F.col("max_degree"))).otherwise(F.col("n_emb"))
    return met.select("pid", "comp", "n_emb", (F.col("twice") / 2).cast("bigint").alias("pairs"), "max_degree", bound.cast("bigint").alias("bound"))


def overlap_components(embeddings: DataFrame) -> DataFrame:
    """``(pid, comp, emb, part)``: components of the overlap graph inside each component of G."""
    from edgemine.operators.components import components

    inc = overlap_incidence(embeddings)
    first = inc.groupBy("pid", "comp", "eid").agg(F.min("emb").alias("first"))
    met = inc.join(first, ["pid", "comp", "eid"]).where("emb <> first").select(F.col("emb").alias("src"), F.col("first").alias("dst")).distinct()
    found = components(met).select(F.col("id").alias("emb"), F.col("comp").alias("part"))
    base = numbered(embeddings).select("pid", "comp", "emb")
    return base.join(found, "emb", "left").select("pid", "comp", "emb", F.coalesce("part", "emb").alias("part"))


def disjoint_violations(chosen: DataFrame) -> DataFrame:
    """Edges of G used twice by one pattern's chosen embeddings; none for a right answer."""
    return overlap_incidence(chosen).groupBy("pid", "comp", "eid").agg(F.count(F.lit(1)).alias("n")).where("n > 1")
