"""Identity of rows whose doc_id may be null or shared."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edgemine.session import written

#: Files of the key table; each holds one range of (doc_id, text).
RANGES = 64


def clashing(docs: DataFrame) -> bool:
    """Whether some doc_id is null or occurs twice: one aggregate over the ids alone."""
    per = docs.groupBy(F.col("doc_id").cast("bigint").alias("id")).agg(F.count(F.lit(1)).alias("n"))
    return not per.where("n > 1 or id is null").isEmpty()


def identified(docs: DataFrame, name: str = "_row") -> tuple[DataFrame, DataFrame | None]:
    """``docs`` with a bigint ``name`` for each distinct (doc_id, text), in the order of doc_id, nulls last, then a hash of the text.

    Where every doc_id is there and its own, the number is the doc_id and the second result is None.  Otherwise the
    numbers come from a table of the distinct pairs, sorted by range and written, which is the second result
    ``(name, doc_id)``.  Rows with equal doc_id and text share a number.
    """
    if name in docs.columns:
        raise ValueError(f"a column named {name} clashes with the row number")
    if not clashing(docs):
        return docs.withColumn(name, F.col("doc_id").cast("bigint")), None
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    marks = [F.col("doc_id").cast("bigint"), F.xxhash64(text), F.xxhash64(F.lit(1), text)]
    pairs = docs.select(*(m.alias(f"_k{i}") for i, m in enumerate(marks))).distinct()
    order = [F.col("_k0").asc_nulls_last(), "_k1", "_k2"]
    ranged = pairs.repartitionByRange(RANGES, *order).sortWithinPartitions(*order)
    keys = written(ranged.withColumn(name, F.monotonically_increasing_id()), "row-numbers")  # written at once, so never dealt anew
    met = docs.join(keys, marks[0].eqNullSafe(F.col("_k0")) & (marks[1] == F.col("_k1")) & (marks[2] == F.col("_k2")))
    return met.select(*(docs[c] for c in docs.columns), name), keys.select(name, F.col("_k0").alias("doc_id"))
