"""Mixing sources to target weights.

Word budgets: all sources together share ``share`` times the corpus by weight; a source stops at
``most`` times its size and the excess goes to the others by weight.  A source's budget is
met by complete epochs first; the rest is a weighted sample without replacement: every
document gets the key ``u ** (1 / quality)`` of a hash ``u`` of its id, documents are taken in
descending key order, and the last one only as far as the budget reaches.

Order statistics over a source of any size use two levels: keys fall into bins of about
:data:`BIN` documents, bins are prefix-summed (one row a bin), and documents only within a bin.
Bins are equal steps of the key's logarithm: whatever the weights, no more than
:data:`DENSEST` of a source's documents lie within one unit of it.

Defined cases: a null text has no words, a null source is a source of its own and last; ties
of the key go by id, size and text; repeated rows are documents of their own, and rows equal in
every column are used as often as the plan says of all of them together; an empty table gives no
rows.  :func:`mixed` carries no extra columns, :func:`repeated` all, of any name but those in
:data:`OWN`, which raise.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from edgemine.session import written

WEIGHTS = (5, 2, 1)
BIN = 2048
#: Greatest density of the natural logarithm of an exponential variable, rounded up.
DENSEST = 0.37
OWN = ("_mark", "_again", "_copies", "_times", "_rest", "_copy")
#: Source tables up to this many rows are broadcast; beyond it the join is a shuffle.
BROADCAST_SOURCES = 200_000
#: Characters of a usual word and the space after it; other word lengths lower a document's quality weight.
USUAL = 6


def sized(docs: DataFrame, seed: str = "mix", marks: tuple[str, ...] = ()) -> DataFrame:
    """Words, quality weight and sampling key of each document; ``marks`` are columns to carry."""
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    rows = docs.select("doc_id", F.col("source").cast("string").alias("source"), text.alias("text"), *marks)
    size = F.regexp_count("text", F.lit(r"[^\x20\x09-\x0D]+")).cast("long")
    rows = rows.select("doc_id", "source", size.alias("size"), F.length("text").alias("chars"), F.xxhash64("text").alias("tie"), *marks)
    usual = F.col("size") * USUAL
    quality = F.when(usual > 0, usual / (usual + F.abs(usual - F.col("chars")))).otherwise(1.0)
    hashed = F.conv(F.substring(F.md5(F.concat(F.coalesce(F.col("doc_id").cast("string"), F.lit("")), F.lit(":"), F.lit(seed))), 1, 12), 16, 10).cast("double")
    key = F.log((hashed + 0.5) / float(1 << 48)) / F.col("quality")
    rows = rows.withColumn("quality", quality).withColumn("key", key).drop("chars")
    return rows.withColumn("named", F.coalesce("source", F.lit(""))).withColumn("unnamed", F.col("source").isNull())


def targets(sizes: DataFrame, weights=WEIGHTS, share: float = 1.5, most: int = 2) -> DataFrame:
    """``(unnamed, named, source_size, n_docs, target)``: budgets by weight, filled up to each source's limit."""
    w = F.element_at(F.array(*(F.lit(float(x)) for x in weights)), ((F.col("place") - 1) % len(weights) + 1).cast("int"))
    sources = sizes.groupBy("unnamed", "named").agg(F.sum("size").alias("source_size"), F.count(F.lit(1)).alias("n_docs"))
    sources = sources.withColumn("place", F.row_number().over(Window.orderBy("unnamed", "named"))).withColumn("weight", w)
    everything = Window.orderBy(F.lit(0)).rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    filled = Window.orderBy(F.col("source_size") / F.col("weight"), "place").rowsBetween(Window.unboundedPreceding, -1)
    limit = most * F.col("source_size")
    level = (F.sum("source_size").over(everything) * share - F.coalesce(F.sum(limit).over(filled), F.lit(0))) / (F.sum("weight").over(everything) - F.coalesce(F.sum("weight").over(filled), F.lit(0.0)))
    sources = sources.withColumn("level", level).withColumn("level", F.max("level").over(everything))
    return sources.select("unnamed", "named", "source_size", "n_docs", F.least(limit.cast("double"), F.col("weight") * F.col("level")).alias("target"))


def mixed(docs: DataFrame, weights=WEIGHTS, share: float = 1.5, most: int = 2, seed: str = "mix", marks: tuple[str, ...] = ()) -> DataFrame:
    """``(doc_id, source, size, source_size, target, taken, copies)`` for every row of ``docs(doc_id, source, text)``, then ``marks``.

    ``taken`` counts words, repeats included; ``copies`` is how often the whole document is used, rounded.
    """
    sizes = written(sized(docs, seed, marks), "sizes")
    budgets = written(targets(sizes, weights, share, most), "budgets")
    if budgets.count() <= BROADCAST_SOURCES:
        budgets = F.broadcast(budgets)
    met = sizes.join(budgets, ["unnamed", "named"])
    steps = F.greatest(F.lit(1), F.ceil(F.col("n_docs") * DENSEST / BIN))
    met = met.withColumn("bin", F.floor(steps * F.log(-F.col("key"))).cast("long"))
    keys = ["unnamed", "named", "bin"]
    per_bin = met.groupBy(*keys).agg(F.sum("size").alias("in_bin"))
    earlier = Window.partitionBy("unnamed", "named").orderBy("bin").rowsBetween(Window.unboundedPreceding, -1)
    per_bin = per_bin.select(*keys, F.coalesce(F.sum("in_bin").over(earlier), F.lit(0)).alias("before"))
    within = Window.partitionBy(*keys).orderBy(F.col("key").desc(), "doc_id", "size", "tie").rowsBetween(Window.unboundedPreceding, -1)
    ranked = met.withColumn("ahead", F.coalesce(F.sum("size").over(within), F.lit(0))).join(per_bin, keys)
    epochs = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(F.lit(0))
    rest = F.round(F.col("target") - epochs * F.col("source_size")).cast("long")
    part = F.greatest(F.lit(0), F.least(F.col("size"), rest - F.col("before") - F.col("ahead")))
    taken = F.least(most * F.col("size"), epochs * F.col("size") + part).cast("long")
    out = ranked.select("doc_id", "source", "size", "source_size", "target", taken.alias("taken"), *marks)
    return out.withColumn("copies", F.when(F.col("size") > 0, F.floor(F.col("taken") / F.col("size") + 0.5)).otherwise(F.lit(0)).cast("int"))


def repeated(docs: DataFrame, **how) -> DataFrame:
    """The rows of ``docs`` as often as the mix uses them, with their columns.

    Rows are known by a hash of all their columns.  Rows that are equal throughout share what the plan gives them:
    each is used as often as it divides evenly, and one of them for the remainder.
    """
    if clash := set(OWN) & set(docs.columns):
        raise ValueError(f"columns {sorted(clash)} clash with the mix")
    marks = ("_mark", "_again")
    whole = F.struct(*(F.col(f"`{c}`") for c in docs.columns))
    if any(kind.startswith(("map", "variant")) for kind in dict(docs.dtypes).values()):
        whole = F.to_json(whole)
    marked = docs.withColumn("_mark", F.xxhash64(whole)).withColumn("_again", F.xxhash64(F.lit(1), whole))
    used = mixed(marked, marks=marks, **how).groupBy(*marks).agg(F.sum("copies").alias("_copies"), F.count(F.lit(1)).alias("_rows")).where("_copies > 0")
    plan = written(used.select(*marks, F.expr("_copies div _rows").cast("int").alias("_times"), F.expr("_copies % _rows").cast("int").alias("_rest")), "copies")

    def times(rows: DataFrame, count: str) -> DataFrame:
        met = rows.join(plan.where(f"{count} > 0"), list(marks))
        return met.withColumn("_copy", F.explode(F.sequence(F.lit(1), F.col(count)))).select(*(F.col(f"`{c}`") for c in docs.columns))

    out = times(marked, "_times")
    uneven = plan.where("_rest > 0")
    return out if uneven.isEmpty() else out.unionByName(times(marked.join(uneven.select(*marks), list(marks), "left_semi").dropDuplicates(list(marks)), "_rest"))


SQL = r"""
WITH base AS (
  SELECT doc_id, source, coalesce(text, '') AS text,
         CAST(len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS BIGINT) AS size
  FROM documents),
keyed AS (
  SELECT doc_id, source, size,
         ln((CAST(CAST('0x' || substr(md5(coalesce(CAST(doc_id AS VARCHAR), '') || ':mix'), 1, 12) AS UBIGINT) AS DOUBLE) + 0.5) / 281474976710656.0)
           / (CASE WHEN size > 0 THEN CAST(size * 6 AS DOUBLE) / (size * 6 + abs(size * 6 - length(text))) ELSE 1.0 END) AS k
  FROM base),
sources AS (
  SELECT source, CAST(sum(size) AS BIGINT) AS source_size,
         CASE (row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 WHEN 0 THEN 5.0::DOUBLE WHEN 1 THEN 2.0::DOUBLE ELSE 1.0::DOUBLE END AS weight,
         row_number() OVER (ORDER BY source NULLS LAST) AS place
  FROM keyed GROUP BY source),
levels AS (
  SELECT *, (sum(source_size) OVER () * 1.5::DOUBLE - coalesce(sum(2 * source_size) OVER before_it, 0))
            / (sum(weight) OVER () - coalesce(sum(weight) OVER before_it, 0)) AS level
  FROM sources
  WINDOW before_it AS (ORDER BY source_size / weight, place ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
budgets AS (
  SELECT source, source_size, least(CAST(2 * source_size AS DOUBLE), weight * max(level) OVER ()) AS target FROM levels),
ranked AS (
  SELECT d.doc_id, d.size, b.source_size, b.target,
         coalesce(sum(d.size) OVER (PARTITION BY d.source ORDER BY k DESC, d.doc_id, d.size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS ahead,
         CASE WHEN b.source_size > 0 THEN floor(b.target / b.source_size) ELSE 0 END AS epochs
  FROM keyed d JOIN budgets b ON d.source IS NOT DISTINCT FROM b.source)
SELECT doc_id, size, source_size, target,
       CAST(least(2 * size, epochs * size + greatest(0, least(size, CAST(round(target - epochs * source_size) AS BIGINT) - ahead))) AS BIGINT) AS taken
FROM ranked
"""
