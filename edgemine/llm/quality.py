"""Quality rules with adaptive thresholds.

Four ratios of each text are summarised per language and source in mergeable quantile
sketches: counts of values by logarithm, so that every quantile is within one per cent of its
value whatever the range, some 1100 bins a group and metric at most, added when merged, the
same in any order.  A group's sketch is merged with that of its language, scaled down to
:data:`PRIOR` documents, and a language's likewise with that of everything: a group of few
documents is judged by its language, one of many by itself, and there is no size at which that
changes at once.  Each fence comes from the quartiles: the third plus :data:`SPREADS` times their
distance, which counts as :data:`LEAST_SPREAD` at least.  No group's fence lies beyond that of its
language, nor (word length aside, which differs by language) beyond that of everything, so a
group full of junk cannot lift its own.  A document is rejected if a ratio lies beyond its group's
fence, or fails the base rule.

Defined cases: a null text has no words; a null language or source is a group of its own;
rows are judged one by one, so repeated rows and ids do not matter; other columns pass through, of
any name but ``q``, ``kept``, ``fences`` and those in :data:`OWN`, which raise; an empty table gives no rows.
"""

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from edgemine.llm.words import CHUNK, U, bytes_of, chunks, grams, mix, powers, prefix, release, words
from edgemine.session import written

STATS = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines"]
_SYMBOL = np.zeros(256, bool)
_SYMBOL[list(b"#*$%&|<>")] = True
#: Documents that the next wider group's sketch counts for in a group's own.
PRIOR = 200
#: Step of the sketch's logarithmic bins: a value is known to half of it.
GAMMA = 1.02
OWN = ("_group", "_lang", "_source")
#: Joining thresholds are broadcast up to this many groups, and joined by shuffle beyond.
BROADCAST_GROUPS = 100_000
#: Least distance of the quartiles, per mille (tenths of a character for the word length): most texts have no symbol or
#: repeat at all, so both quartiles are 0, while one line of three said twice is still clean text.
LEAST_SPREAD = {"m_symbols": 3, "m_dup_lines": 60, "m_repeats": 60, "m_length": 3}
METRICS = tuple(LEAST_SPREAD)
#: Ratios that are held to one fence over all languages.
ANY_LANGUAGE = ("m_symbols", "m_dup_lines", "m_repeats")
SPREADS = 6


def _repeated(keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Which keys occur twice or more, and which of these are not the first."""
    order = np.argsort(keys, kind="stable")
    k = keys[order]
    same = np.zeros(len(k), bool)
    same[1:] = k[1:] == k[:-1]
    later, any_ = np.zeros(len(k), bool), np.zeros(len(k), bool)
    later[order] = same
    same[:-1] |= same[1:]
    any_[order] = same
    return any_, later


def _per_row(at: np.ndarray, offs: np.ndarray) -> np.ndarray:
    """Counts of the marked positions in each row."""
    total = np.concatenate([[0], np.cumsum(at)])
    return total[offs[1:]] - total[offs[:-1]]


def text_stats(texts: pa.Array):
    """Arrays of :data:`STATS`, a chunk of rows at a time."""
    data, offs = bytes_of(texts)
    for i, j in chunks(offs, CHUNK // 4):
        part, rows = data[offs[i] : offs[j]], offs[i : j + 1] - offs[i]
        hashes, word_offs, start, end = words(part, rows)
        inside = np.zeros(len(part) + 1, np.int8)
        inside[start] += 1
        inside[end] -= 1
        inside = np.cumsum(inside[:-1]).astype(bool) if len(part) else inside[:0].astype(bool)
        three, gram_offs = grams(hashes, word_offs, 3)
        row_of = np.repeat(np.arange(j - i), np.diff(gram_offs)).astype(np.uint64)
        twice, _ = _repeated(mix(three + row_of * U(0x9FB21C651E98DF25)))
        first = np.flatnonzero(twice)
        first += np.repeat(word_offs[:-1] - gram_offs[:-1], np.diff(gram_offs))[first]
        covered = np.zeros(len(hashes), bool)
        for k in range(3):
            covered[first + k] = True
        cuts = np.flatnonzero(part == 10)
        begins = np.unique(np.concatenate([rows[:-1][np.diff(rows) > 0], cuts[cuts + 1 < len(part)] + 1])).astype(np.int64)
        ends = np.minimum.reduce([np.append(begins[1:], len(part))]) if len(begins) else begins
        ends = ends - (part[ends - 1] == 10)
        marks = np.concatenate([[0], np.cumsum(inside)])
        full = marks[ends] > marks[begins] if len(begins) else np.zeros(0, bool)
        begins, ends = begins[full], ends[full]
        line_row = (np.searchsorted(rows, begins, "right") - 1).astype(np.uint64)
        sums, (_, inv) = prefix(part), powers(len(part) + 1)
        line = mix((sums[ends] - sums[begins]) * inv[begins] + (ends - begins).astype(np.uint64) * U(0xD6E8FEB86659FD93) + line_row * U(0x9FB21C651E98DF25))
        _, later = _repeated(line)
        line_offs = np.searchsorted(begins, rows)
        yield [
            np.diff(word_offs),
            _per_row(inside & ((part & 0xC0) != 0x80), rows),
            _per_row(_SYMBOL[part], rows),
            _per_row(later, line_offs),
            _per_row(covered, word_offs),
            np.diff(line_offs),
        ]


@F.arrow_udf(T.StructType([T.StructField(c, T.LongType()) for c in STATS]))
def _stats(texts: pa.Array) -> pa.Array:
    parts = list(text_stats(texts))
    release()
    return pa.StructArray.from_arrays([pa.array(np.concatenate([p[k] for p in parts]) if parts else [], pa.int64()) for k in range(len(STATS))], STATS)


def measured(docs: DataFrame) -> DataFrame:
    """``docs`` with a struct column ``q`` of the counts, ratios and the base verdict."""
    s = docs.withColumn("q", _stats(F.col("text").cast("string")))
    count = {c: F.col(f"q.{c}") for c in STATS}
    over = lambda top, bottom: F.when(F.col(f"q.{bottom}") > 0, F.expr(f"{top} div nullif(q.{bottom}, 0)")).otherwise(0).cast("long")
    ratios = {
        "m_symbols": over("1000 * q.n_symbols", "word_chars"),
        "m_dup_lines": over("1000 * q.n_dup_lines", "n_lines"),
        "m_repeats": over("1000 * q.n_repeat_words", "n_words"),
        "m_length": over("10 * q.word_chars", "n_words"),
    }
    failed = (count["n_words"] < 50) | (100 * count["n_repeat_words"] > 50 * count["n_words"])
    return s.withColumn("q", F.struct(*(v.alias(c) for c, v in count.items()), *(v.alias(k) for k, v in ratios.items()), failed.alias("base_failed")))


def binned(value):
    """Bin of a ratio: 0 for none, then one for each factor :data:`GAMMA`."""
    return F.when(value > 0, F.ceil(F.log(value) / F.lit(math.log(GAMMA))) + 1).otherwise(0).cast("long")


def value_of(bin_):
    """The value that stands for a bin."""
    return F.when(bin_ > 0, F.pow(F.lit(GAMMA), bin_ - 1) * (2 / (1 + GAMMA))).otherwise(0.0)


def sketches(measured_docs: DataFrame) -> DataFrame:
    """``(lang, source, metric, bin, n)`` over the documents that pass the base rule; merging adds n."""
    passed = measured_docs.where("not q.base_failed").select("lang", "source", *(binned(F.col(f"q.{m}")).alias(m) for m in METRICS))
    each = passed.select("lang", "source", F.explode(F.create_map(*(x for m in METRICS for x in (F.lit(m), F.col(m))))).alias("metric", "bin"))
    return each.groupBy("lang", "source", "metric", "bin").agg(F.count(F.lit(1)).alias("n"))


def _fences(weighed: DataFrame, keys: list[str]) -> DataFrame:
    """``(keys, metric, fence)`` from ``(keys, metric, bin, w)``, bins of one group given more than once included."""
    merged = weighed.groupBy(*keys, "metric", "bin").agg(F.sum("w").alias("w"))
    w = Window.partitionBy(*keys, "metric")
    run = merged.withColumn("upto", F.sum("w").over(w.orderBy("bin"))).withColumn("total", F.sum("w").over(w))
    quartile = lambda p: value_of(F.min(F.when(F.col("upto") >= F.col("total") * p * (1 - 1e-12), F.col("bin"))))
    spread = F.element_at(F.create_map(*(F.lit(float(x)) if not isinstance(x, str) else F.lit(x) for item in LEAST_SPREAD.items() for x in item)), F.col("metric"))
    per = run.groupBy(*keys, "metric").agg(quartile(0.25).alias("q1"), quartile(0.75).alias("q3"))
    return per.select(*keys, "metric", (F.col("q3") + SPREADS * F.greatest(F.col("q3") - F.col("q1"), spread)).alias("fence"))


def _shrunk(own: DataFrame, wider: DataFrame, keys: list[str], wider_keys: list[str]) -> DataFrame:
    """``own`` bins with the wider group's added, scaled to :data:`PRIOR` documents; keys are compared null-safe."""
    total = wider.groupBy(*wider_keys, "metric").agg(F.sum("n").alias("total"))
    groups = own.select(*keys, "metric").distinct()

    def met(left: DataFrame, right: DataFrame, on: list[str], columns: list) -> DataFrame:
        right = right.select(*(F.col(c).alias(f"r_{c}") for c in right.columns))
        same = F.lit(True)
        for c in on:
            same = same & F.col(c).eqNullSafe(F.col(f"r_{c}"))
        return left.join(right, same).select(*columns)

    scaled = met(wider, total, [*wider_keys, "metric"], [*wider_keys, "metric", "bin", (F.col("n") * (PRIOR / F.col("r_total"))).alias("w")])
    lent = met(groups, scaled, [*wider_keys, "metric"], [*keys, "metric", F.col("r_bin").alias("bin"), F.col("r_w").alias("w")])
    return own.select(*keys, "metric", "bin", F.col("n").cast("double").alias("w")).unionByName(lent)


def thresholds(sketch: DataFrame) -> DataFrame:
    """One row per language and source with each metric's fence."""
    of_lang = sketch.groupBy("lang", "metric", "bin").agg(F.sum("n").alias("n"))
    of_all = sketch.groupBy("metric", "bin").agg(F.sum("n").alias("n"))
    own = _fences(_shrunk(sketch, of_lang, ["lang", "source"], ["lang"]), ["lang", "source"])
    lang = _fences(_shrunk(of_lang, of_all, ["lang"], []), ["lang"])
    every = _fences(of_all.select("metric", "bin", F.col("n").cast("double").alias("w")), [])
    lang = lang.select(F.col("lang").alias("l_lang"), F.col("metric").alias("l_metric"), F.col("fence").alias("l_fence"))
    every = every.select(F.col("metric").alias("a_metric"), F.col("fence").alias("a_fence"))
    both = own.join(lang, F.col("lang").eqNullSafe(F.col("l_lang")) & (F.col("metric") == F.col("l_metric"))).join(every, F.col("metric") == F.col("a_metric"))
    fence = F.when(F.col("metric").isin(*ANY_LANGUAGE), F.least("fence", "l_fence", "a_fence")).otherwise(F.least("fence", "l_fence"))
    per = both.select("lang", "source", "metric", fence.alias("fence"))
    return per.groupBy("lang", "source").agg(*(F.max(F.when(F.col("metric") == m, F.col("fence"))).alias(f"t_{m}") for m in METRICS))


def judged(docs: DataFrame) -> DataFrame:
    """``docs`` plus ``q`` (counts, ratios, ``base_failed``), ``fences`` (of its group by metric) and ``kept``.

    Two passes over the texts: one for the sketches, one to judge; the thresholds between are one small row a group.
    """
    if clash := {"q", "kept", "fences", *OWN} & set(docs.columns):
        raise ValueError(f"columns {sorted(clash)} clash with the result")
    marked = measured(docs)
    sketch = written(sketches(marked), "sketches")
    limits = written(thresholds(sketch).select(F.struct("lang", "source").alias("g"), *(f"t_{m}" for m in METRICS)), "thresholds")
    limits = limits.select(F.xxhash64("g.lang", "g.source", F.isnull("g.lang"), F.isnull("g.source")).alias("_group"), F.col("g.lang").alias("_lang"), F.col("g.source").alias("_source"), *(f"t_{m}" for m in METRICS))
    if limits.count() <= BROADCAST_GROUPS:
        limits = F.broadcast(limits)
    keyed = marked.withColumn("_group", F.xxhash64("lang", "source", F.isnull("lang"), F.isnull("source")))
    met = keyed.join(limits, (keyed["_group"] == limits["_group"]) & F.col("lang").eqNullSafe(F.col("_lang")) & F.col("source").eqNullSafe(F.col("_source")), "left")
    within = F.lit(True)
    for m in METRICS:
        within = within & (F.col(f"q.{m}") <= F.coalesce(F.col(f"t_{m}"), F.lit(math.inf)))
    kept = ~F.col("q.base_failed") & within
    fences = F.struct(*(F.col(f"t_{m}").alias(m) for m in METRICS))
    return met.select(*(F.col(f"`{c}`") for c in docs.columns), "q", fences.alias("fences"), F.coalesce(kept, F.lit(False)).alias("kept"))


def accepted(docs: DataFrame) -> DataFrame:
    """The rows of ``docs`` that the rules keep."""
    return judged(docs).where("kept").select(*(F.col(f"`{c}`") for c in docs.columns))
