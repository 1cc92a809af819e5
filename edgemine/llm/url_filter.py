"""URL rules by host suffix and path prefix.

Each row's host and path are expanded into every host suffix (at label borders) joined with
every path prefix of a length that some rule has.  Expressions meet rules by an equi-join on
the first 32 bits of their SHA-256 alone; among what meets, the full digest confirms the match;
the longest rule wins.

Defined cases: a null url, or one without ``://``, has an empty host and path and gets the
default verdict; ties between equally long rules go to the longer host, then to block;
rules are compared as given; extra columns of the pages are not carried; an empty rule
table leaves every url with the default; repeated rows each get their verdict.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

#: Rules up to this many rows are broadcast; a larger table is joined by shuffle, salted for hot expressions.
BROADCAST_RULES = 500_000
SALTS = 16


def located(urls: DataFrame, url: str = "url") -> DataFrame:
    """Adds ``host`` and ``path``."""
    has = F.col(url).contains("://")
    rest = F.substring_index(F.expr(f"substr({url}, instr({url}, '://') + 3)"), "#", 1)
    rest = F.substring_index(rest, "?", 1)
    host = F.substring_index(rest, "/", 1)
    lowered = F.translate(host, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    path = F.expr("substr(_rest, length(_host) + 1)")
    return (
        urls.withColumn("_rest", F.when(has, rest).otherwise(F.lit("")))
        .withColumn("_host", F.when(has, host).otherwise(F.lit("")))
        .withColumn("host", F.when(has, lowered).otherwise(F.lit("")))
        .withColumn("path", path)
        .drop("_rest", "_host")
    )


def _digest(host, path):
    return F.sha2(F.concat(host, F.lit("\n"), path).cast("binary"), 256)


def _short(digest):
    return F.conv(F.substring(digest, 1, 8), 16, 10).cast("bigint")


def prepared(rules: DataFrame) -> DataFrame:
    """Rules ``(host, path, verdict)`` with their digests and precedence; rules with a null part are left out."""
    usable = rules.select("host", "path", "verdict").where("host is not null and path is not null and verdict is not null").distinct()
    digest = _digest(F.col("host"), F.col("path"))
    order = [F.length("host") + F.length("path"), F.length("host"), F.when(F.col("verdict") == "block", 1).otherwise(0), "host", "path", "verdict"]
    ranked = usable.withColumn("rank", F.row_number().over(Window.orderBy(*order)))
    return ranked.select("rank", digest.alias("digest"), _short(digest).alias("short"), F.concat("host", "path").alias("rule"), "verdict")


def expressions(sites: DataFrame, lengths: list[int]) -> DataFrame:
    """Each row of ``sites(host, path, ...)`` once for every expression, with its digest and hash prefix."""
    labels = F.split("host", r"\.", -1)
    suffixes = F.transform(F.sequence(F.lit(1), F.size(labels)), lambda i: F.array_join(F.slice(labels, i, F.size(labels)), "."))
    sizes = F.array(*(F.lit(n) for n in lengths)) if lengths else F.array().cast("array<int>")
    prefixes = F.transform(F.filter(sizes, lambda n: n <= F.length("path")), lambda n: F.substr(F.col("path"), F.lit(1), n))
    each = sites.withColumn("_suffix", F.explode(suffixes)).withColumn("_prefix", F.explode_outer(prefixes))
    digest = _digest(F.col("_suffix"), F.col("_prefix"))
    return each.withColumn("digest", digest).withColumn("short", _short(F.col("digest"))).drop("_suffix", "_prefix")


def judged(pages: DataFrame, rules: DataFrame, default: str = "allow") -> DataFrame:
    """``(page_id, host, path, rule, verdict)`` for every row of ``pages(page_id, url)``."""
    ready = prepared(rules)
    stats = rules.agg(F.count(F.lit(1)).alias("n"), F.sort_array(F.collect_set(F.length("path"))).alias("lengths")).first()
    rows = located(pages.select("page_id", "url")).select("page_id", "host", "path").withColumn("_row", F.monotonically_increasing_id())
    asked = expressions(rows, stats.lengths)
    keys = ["short"]
    if stats.n <= BROADCAST_RULES:
        ready = F.broadcast(ready)
        small = ready
    else:
        small = ready
        asked = asked.withColumn("_salt", F.pmod(F.xxhash64("_row"), F.lit(SALTS)).cast("int"))
        ready = ready.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
        keys = ["_salt", *keys]
    met = asked.join(ready.select(*keys, "rank", F.col("digest").alias("_sure")), keys, "left")
    met = met.withColumn("rank", F.when(F.col("digest") == F.col("_sure"), F.col("rank")))
    best = met.groupBy("_row", "page_id", "host", "path").agg(F.max("rank").alias("rank"))
    return best.join(small.select("rank", "rule", "verdict"), "rank", "left").select("page_id", "host", "path", "rule", F.coalesce("verdict", F.lit(default)).alias("verdict"))
