"""Homomorphic multiset fingerprints of documents.

A text is the multiset of its paragraphs (lines, long ones as sentences).  Each paragraph
hashes to a wide vector; the fingerprint is the sum of the vectors modulo powers of two, so
it does not depend on order, and paragraphs are inserted and deleted by adding and
subtracting.  Parts of the vector, all summed modulo 2**62: the number 1 (a count), the halves
of two 64-bit hashes (for equality), and the 64 bits of the first spread over 22 longs as
three lanes of 21 bits (for likeness: with each bit read as +1 or -1 the lane sums are a random
projection of the multiset, whose cosine estimates the share of paragraphs in common).

Defined cases: null and empty texts have the all-zero fingerprint, alike only to each other;
lanes carry into their neighbours beyond two million paragraphs, which leaves equality,
insertion and deletion exact; repeated paragraphs count.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from edgemine.session import written

LANES, PER_LONG, WIDTH = 64, 3, 21
LONGS = -(-LANES // PER_LONG)
FIRST = 5
_MODULUS = (1 << 62) - 1
#: Rows of a bucket in which neighbours are found; one text of each bucket's edge is looked up apart.
BUCKET = 1000
KNOTS = 256
#: Bucket tables up to this many rows are broadcast; beyond it they are joined by shuffle.
BROADCAST_HEADS = 500_000


def paragraphs(text) -> Column:
    return F.regexp_extract_all(text, F.lit(r"[^.!?\n]+[.!?\n]*|[.!?\n]+"), F.lit(0))


def _hashes(items, seed: int) -> Column:
    return F.transform(items, lambda p: F.xxhash64(p, F.lit(seed)))


def _sums(a, b) -> Column:
    """The fingerprint (5 + LONGS longs) from the two hashes of every paragraph."""
    zero, low = F.lit(0).cast("bigint"), F.lit(0xFFFFFFFF).cast("bigint")

    def total(hashes, part):
        return F.aggregate(hashes, zero, lambda acc, h: acc.bitwiseAND(F.lit(_MODULUS)) + part(h))

    spread = F.lit(sum(1 << WIDTH * k for k in range(PER_LONG))).cast("bigint")
    halves = [total(x, part) for x in (a, b) for part in (lambda h: h.bitwiseAND(low), lambda h: F.shiftrightunsigned(h, 32))]
    lanes = F.transform(F.sequence(F.lit(0), F.lit(WIDTH - 1)), lambda k: total(a, lambda h: _shifted(h, k).bitwiseAND(spread)))
    top = total(a, lambda h: F.shiftrightunsigned(h, 63))
    whole = F.concat(F.array(F.size(a).cast("bigint"), *halves), lanes, F.array(top))
    return F.transform(whole, lambda v: v.bitwiseAND(F.lit(_MODULUS)))


def _shifted(value, places) -> Column:
    return F.call_function("shiftrightunsigned", value, places)


def summed(items: Column) -> Column:
    """Fingerprint of an array of paragraphs."""
    return _sums(_hashes(items, 1), _hashes(items, 2))


def with_fingerprint(df: DataFrame, text: str, name: str) -> DataFrame:
    """``df`` with the fingerprint of a text column; each step is a column of its own, so that it is computed once."""
    df = df.withColumn("_items", paragraphs(F.coalesce(F.col(text).cast("string"), F.lit(""))))
    df = df.withColumn("_a", _hashes("_items", 1)).withColumn("_b", _hashes("_items", 2)).drop("_items")
    return df.withColumn(name, _sums(F.col("_a"), F.col("_b"))).drop("_a", "_b")


def joined(x: Column, y: Column, sign: int = 1) -> Column:
    """Fingerprint of a text after the paragraphs with fingerprint ``y`` come in (or go, with sign -1)."""
    return F.zip_with(x, y, lambda p, q: (p + q if sign > 0 else p - q).bitwiseAND(F.lit(_MODULUS)))


def as_text(fingerprint: Column) -> Column:
    return F.array_join(F.transform(fingerprint, lambda v: F.lpad(F.lower(F.hex(v)), 16, "0")), "")


def _signed(fingerprint: Column) -> Column:
    """The 64 lanes as sums of +1 and -1."""
    field = F.lit((1 << WIDTH) - 1).cast("bigint")
    n = F.get(fingerprint, F.lit(0))

    def lane(x):
        at = F.lit(FIRST) + F.when(x < LANES - 1, x % WIDTH).otherwise(WIDTH)
        places = F.when(x < LANES - 1, F.floor(x / WIDTH) * WIDTH).otherwise(0).cast("int")
        return 2 * _shifted(F.get(fingerprint, at), places).bitwiseAND(field) - n

    return F.transform(F.sequence(F.lit(0), F.lit(LANES - 1)), lane)


def likeness(x: Column, y: Column) -> Column:
    """0 to 1: cosine of the two lane vectors; 1 for equal fingerprints."""
    return _likeness(x, y, _signed(x), _signed(y))


def _likeness(x, y, p, q) -> Column:
    def dot(u, v):
        return F.aggregate(F.zip_with(u, v, lambda s, t: s.cast("double") * t), F.lit(0.0), lambda acc, s: acc + s)

    size = F.sqrt(dot(p, p)) * F.sqrt(dot(q, q))
    return F.when(x == y, 1.0).when(size > 0, F.greatest(F.lit(0.0), F.least(F.lit(1.0), dot(p, q) / size))).otherwise(0.0)


def fingerprints(docs: DataFrame) -> DataFrame:
    """``docs`` with ``fingerprint``."""
    return with_fingerprint(docs, "text", "fingerprint")


def bucketed(docs: DataFrame) -> DataFrame:
    """``docs`` with ``_bucket``, which falls as doc_id rises, about :data:`BUCKET` rows each; null ids come last.

    Quantile knots of the ids divide the range; between knots buckets have equal width.
    """
    ids = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"))
    stats = ids.agg(F.count(F.lit(1)).alias("n"), F.percentile_approx("doc_id", [k / KNOTS for k in range(KNOTS + 1)], 10 * KNOTS).alias("knots")).first()
    knots = sorted(set(stats.knots or [0]))
    per = max(1, -(-stats.n // (BUCKET * max(1, len(knots) - 1))))
    known = F.array(*(F.lit(k).cast("bigint") for k in knots))
    at = F.greatest(F.lit(1), F.size(F.filter(known, lambda k: k <= F.col("doc_id"))))
    low, high = F.get(known, at - 1), F.coalesce(F.get(known, at), F.get(known, at - 1))
    share = (F.col("doc_id").cast("double") - low.cast("double")) / (high.cast("double") - low.cast("double")) * per
    inner = F.when(high > low, F.least(F.lit(per - 1), F.floor(share))).otherwise(0)
    inner = F.greatest(F.lit(0), inner)
    bucket = F.lit(len(knots) * per) - ((at - 1) * per + inner)
    return docs.withColumn("_bucket", F.when(F.col("doc_id").isNull(), len(knots) * per + 1).otherwise(bucket).cast("long"))


def with_next(docs: DataFrame, columns: list[str], derive=lambda df: df) -> DataFrame:
    """``derive(docs)`` with ``next_<c>``: the columns of the next document by descending doc_id, the first after the last.

    Ties go by a hash of the text; among equal rows any is next.
    """
    placed = bucketed(docs)
    first = [F.col("doc_id").desc_nulls_last(), F.xxhash64("text").asc()]
    heads = placed.groupBy("_bucket").agg(F.max("doc_id").alias("_head"))
    after = Window.orderBy(F.col("_bucket"))
    everything = Window.orderBy(F.lit(0)).rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    heads = written(heads.withColumn("_before", F.coalesce(F.lag("_bucket").over(after), F.max("_bucket").over(everything))), "heads")
    if heads.count() <= BROADCAST_HEADS:
        heads = F.broadcast(heads)
    found = placed.join(heads, "_bucket").where(F.col("doc_id").eqNullSafe(F.col("_head")))
    row = F.row_number().over(Window.partitionBy("_before").orderBy(*first))
    found = written(found.withColumn("_n", row).where("_n = 1").drop("_n"), "edges")
    found = derive(found).select(F.col("_before").alias("_bucket"), *(F.col(c).alias(f"_edge_{c}") for c in columns))
    w = Window.partitionBy("_bucket").orderBy(*first)
    seen = derive(placed)
    kept = [c for c in seen.columns if c != "_bucket"]
    seen = seen.select("*", F.lead(F.lit(False), 1, True).over(w).alias("_is_last"), *(F.lead(c).over(w).alias(f"_lead_{c}") for c in columns))
    met = seen.join(found, "_bucket", "left")
    return met.select(*kept, *(F.when(F.col("_is_last"), F.col(f"_edge_{c}")).otherwise(F.col(f"_lead_{c}")).alias(f"next_{c}") for c in columns))


def compared(docs: DataFrame) -> DataFrame:
    """Fingerprints of every text of ``docs(doc_id, text)`` and of its edited text, and their likeness."""
    whole = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    met = with_next(whole, ["text", "fingerprint"], fingerprints)
    n = F.length("text")
    half = F.floor(n / 2).cast("int")
    edited = F.concat(F.substr("text", F.lit(1), n - half), F.substr("next_text", F.lit(1), half))
    met = met.select("doc_id", n.cast("long").alias("n_chars"), "fingerprint", "next_fingerprint", edited.alias("edited"))
    met = with_fingerprint(met, "edited", "edited_fingerprint")
    for name in ("fingerprint", "edited_fingerprint", "next_fingerprint"):
        met = met.withColumn(f"_{name}", _signed(F.col(name)))
    return met.select(
        "doc_id",
        "n_chars",
        F.sha2(F.col("edited").cast("binary"), 256).alias("edited_sha256"),
        as_text(F.col("fingerprint")).alias("fingerprint"),
        as_text(F.col("edited_fingerprint")).alias("edited_fingerprint"),
        *(
            _likeness(F.col("fingerprint"), F.col(other), F.col("_fingerprint"), F.col(f"_{other}")).alias(name)
            for name, other in (("near_edited", "edited_fingerprint"), ("near_next", "next_fingerprint"))
        ),
    )
