"""Text records of a graph: ``v id label`` and ``e source target label``, one a line."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from edgemine.model import LabeledGraph
from edgemine.session import shared_root


def text_of(graph: LabeledGraph) -> DataFrame:
    """One ``value`` a vertex or edge; labels are names (spaces become underscores)."""
    names = graph.labels.select("kind", "label", F.translate("name", " ", "_").alias("name"))
    v = graph.vertices.join(names.where("kind = 'v'"), F.col("vlabel") == F.col("label")).select(F.concat_ws(" ", F.lit("v"), "vid", "name").alias("value"))
    e = graph.edges.join(names.where("kind = 'e'"), F.col("elabel") == F.col("label")).select(F.concat_ws(" ", F.lit("e"), "src", "dst", "name").alias("value"))
    return v.unionByName(e)


def write_lines(lines: DataFrame, path: str | None = None) -> str:
    path = path or f"{shared_root(lines.sparkSession)}/edge-list-{uuid.uuid4().hex}"
    lines.write.text(path)
    return path


def read_text(spark: SparkSession, path: str) -> tuple[DataFrame, DataFrame]:
    """``(vid, name)`` and ``(src, dst, name)``; a line of another form is an error."""
    part = F.split("value", " ")
    lines = spark.read.text(path).select(part.alias("p")).where(F.size("p") > 1)
    kind = F.get("p", F.lit(0))
    lines = lines.withColumn("kind", F.when(kind.isin("v", "e"), kind).otherwise(F.raise_error(F.lit("a line is neither a vertex nor an edge"))))
    at = lambda i: F.get("p", F.lit(i))
    v = lines.where("kind = 'v'").select(at(1).cast("long").alias("vid"), at(2).alias("name"))
    e = lines.where("kind = 'e'").select(at(1).cast("long").alias("src"), at(2).cast("long").alias("dst"), at(3).alias("name"))
    return v, e


def write_result(patterns: DataFrame, path: str, mode: str = "errorifexists") -> None:
    """Patterns as Parquet in folders by size, so that one size is read alone; a result that is there already is an error unless ``mode`` says otherwise."""
    patterns.write.mode(mode).partitionBy("k").parquet(path)
