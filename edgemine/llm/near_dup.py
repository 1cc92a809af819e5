"""Near-duplicate documents by b-bit MinHash.

Per document: the set of distinct n-word shingles, 256 minima, their low 4 bits packed
into longs, and 32 band keys of 4 minima each.  Candidates come from equal band keys; the
packed signatures give a collision-corrected estimate by bit counts.  A parity sketch (one
bit for each of 512 cells: is the number of shingles there odd?) bounds it from the other
side: cells in which two sketches differ are never more than the shingles that only one set
has, so a pair with too many differing cells is surely below the similarity.  Full sets
confirm each link.  At the threshold a link is missed by all bands with probability
(1 - 0.8**4)**32 < 1e-7 and by the estimate (cut five deviations lower) with less.

Groups are never expanded into pairs.  Documents with the same set collapse into one
node.  In two linear rounds every node is compared with one member of its buckets (the
least, then the greatest of another component).  Buckets that then still span several
components compare members of different components only, in blocks, by an equi-join on
(bucket, block pair); a pair comes from the first band it shares.

Defined cases: a null or word-less text has an empty set and is linked with nothing;
with fewer than n words the whole sequence is the one shingle.  Rows with one doc_id and
different texts, or without a doc_id, are nodes of their own (:mod:`rows`), rows with equal
doc_id and text are one node; ``component_id`` is the doc_id of the component's least node, and
null only if no member has one.  Very long texts are hashed whole; an empty table gives no
rows; :func:`deduplicated` carries extra columns, of any name but ``_row``.
"""

from __future__ import annotations

import hashlib
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edgemine.llm.rows import identified
from edgemine.llm.words import CHUNK, U, bytes_of, chunks, grams, mix, release, words
from edgemine.operators.components import components
from edgemine.session import dropped, settle, written

BANDS, ROWS, BITS = 32, 4, 4
MINIMA = 256
LONGS = MINIMA * BITS // 64
CELLS = 512
#: Members of a bucket in one block of the cross-component comparison.
BLOCK = 256
_SEEDS = mix(np.arange(1, 2 * MINIMA + 1, dtype=np.uint64) * U(0xA0761D6478BD642F))
_XOR, _MUL = _SEEDS[:MINIMA], _SEEDS[MINIMA:] | U(1)
_SIG = [f"s{i}" for i in range(LONGS)]
_ODD = [f"o{i}" for i in range(CELLS // 64)]


def shingle_sets(texts: pa.Array, n: int):
    """Sorted distinct shingle hashes of each text, a chunk of rows at a time."""
    data, offs = bytes_of(texts)
    for i, j in chunks(offs, CHUNK // 2):
        part = offs[i : j + 1] - offs[i]
        hashes, word_offs, _, _ = words(data[offs[i] : offs[j]], part, lower=True)
        shingles, gram_offs = grams(hashes, word_offs, n)
        sets = []
        for a, b, c, d in zip(word_offs[:-1], word_offs[1:], gram_offs[:-1], gram_offs[1:], strict=True):
            if d > c:
                sets.append(np.unique(shingles[c:d]))
            elif b > a:
                whole = np.zeros(1, np.uint64)
                for h in hashes[a:b]:
                    whole = whole * U(0x2545F4914F6CDD1D) + h
                sets.append(mix(whole + U(int(b - a))))
            else:
                sets.append(np.empty(0, np.uint64))
        yield sets


def _minima(sets: list[np.ndarray]) -> np.ndarray:
    """``(len(sets), MINIMA)`` minima; no set may be empty."""
    flat = np.concatenate(sets)
    starts = np.concatenate([[0], np.cumsum([len(s) for s in sets])[:-1]])
    out = np.empty((len(sets), MINIMA), np.uint64)
    for k in range(MINIMA):
        out[:, k] = np.minimum.reduceat((flat ^ _XOR[k]) * _MUL[k], starts)
    return out


def _packed(minima: np.ndarray) -> np.ndarray:
    low = (mix(minima) >> U(17)) & U((1 << BITS) - 1)
    per = 64 // BITS
    shifts = np.arange(per, dtype=np.uint64) * U(BITS)
    return np.bitwise_or.reduce(low.reshape(len(minima), LONGS, per) << shifts, axis=2)


def _parities(sets: list[np.ndarray]) -> np.ndarray:
    """``(len(sets), CELLS / 64)`` parity sketches; the sketch of a symmetric difference is the XOR of two."""
    flat = np.concatenate(sets) * U(0x9E3779B97F4A7C15)
    row = np.repeat(np.arange(len(sets)), [len(s) for s in sets])
    cell = (flat >> U(65 - CELLS.bit_length())).astype(np.int64)
    odd = (np.bincount(row * CELLS + cell, minlength=len(sets) * CELLS) & 1).astype(np.uint8)
    return np.packbits(odd.reshape(len(sets), CELLS), axis=1).view(np.int64)


def _band_keys(minima: np.ndarray) -> np.ndarray:
    rows = minima[:, : BANDS * ROWS].reshape(len(minima), BANDS, ROWS)
    acc = np.arange(BANDS, dtype=np.uint64) * U(0xE7037ED1A0B428DB)
    for r in range(ROWS):
        acc = mix(acc * U(0x2545F4914F6CDD1D) + rows[:, :, r])
    return acc.view(np.int64)


SIGNATURES = f"node bigint, doc_id bigint, n_shingles bigint, digest binary, {', '.join(f'{s} bigint' for s in _SIG + _ODD)}, bands array<bigint>"


def signatures(docs: DataFrame, n: int) -> DataFrame:
    """One row for each of ``docs(node, doc_id, text)``: set size, set digest, packed signature, parity sketch and band keys."""

    def sign(batches):
        for batch in batches:
            nodes, ids = batch.column(0), batch.column(1)
            at = 0
            for sets in shingle_sets(batch.column(2), n):
                some = [i for i, s in enumerate(sets) if len(s)]
                packed = np.zeros((len(sets), LONGS + len(_ODD)), np.int64)
                bands: list = [[]] * len(sets)
                if some:
                    minima = _minima([sets[i] for i in some])
                    packed[some] = np.hstack([_packed(minima).view(np.int64), _parities([sets[i] for i in some])])
                    keys = _band_keys(minima)
                    for i, row in zip(some, keys, strict=True):
                        bands[i] = row
                digests = [hashlib.blake2b(s.tobytes(), digest_size=16).digest() if len(s) else None for s in sets]
                yield pa.RecordBatch.from_arrays(
                    [nodes.slice(at, len(sets)), ids.slice(at, len(sets)), pa.array([len(s) for s in sets], pa.int64()), pa.array(digests, pa.binary()), *(pa.array(packed[:, i]) for i in range(packed.shape[1])), pa.array(bands, pa.list_(pa.int64()))],
                    names=["node", "doc_id", "n_shingles", "digest", *_SIG, *_ODD, "bands"],
                )
                at += len(sets)
            release()

    return docs.select("node", F.col("doc_id").cast("bigint"), F.col("text").cast("string")).mapInArrow(sign, SIGNATURES)


def _equal_nibbles(a: str, b: str):
    """How many of the packed minima agree, by bit counts."""
    ones = F.lit(0x1111111111111111).cast("bigint")
    count = F.lit(0)
    for s in _SIG:
        x = F.col(f"{a}{s}").bitwiseXOR(F.col(f"{b}{s}"))
        x = x.bitwiseOR(F.shiftrightunsigned(x, 1))
        x = x.bitwiseOR(F.shiftrightunsigned(x, 2))
        count = count + F.bit_count(x.bitwiseAND(ones))
    return F.lit(MINIMA) - count


def estimated(a: str = "a_", b: str = "b_"):
    """Similarity from the share of equal low bits, corrected for chance agreement."""
    chance = 1.0 / (1 << BITS)
    return (_equal_nibbles(a, b) / F.lit(float(MINIMA)) - F.lit(chance)) / F.lit(1 - chance)


def _slack(percent: int) -> float:
    s = percent / 100
    chance = 1.0 / (1 << BITS)
    p = s + (1 - s) * chance
    return s - 5 * (p * (1 - p) / MINIMA) ** 0.5 / (1 - chance)


def _plausible(percent: int):
    """Set sizes, parity sketches and the estimate allow the similarity; the first two are exact bounds."""
    sizes = F.least("a_n", "b_n") * 100 >= F.greatest("a_n", "b_n") * percent
    differ = reduce(lambda x, y: x + y, [F.bit_count(F.col(f"a_{o}").bitwiseXOR(F.col(f"b_{o}"))) for o in _ODD])
    return sizes & (differ * (100 + percent) <= (F.col("a_n") + F.col("b_n")) * (100 - percent)) & (estimated() >= _slack(percent))


def _confirmed(pairs: DataFrame, docs: DataFrame, n: int, percent: int) -> DataFrame:
    """Pairs ``(a, b)`` whose full shingle sets reach the similarity."""
    texts = docs.select(F.col("node").alias("id"), F.col("text").cast("string"))
    both = pairs.join(texts.select(F.col("id").alias("a"), F.col("text").alias("text_a")), "a")
    both = both.join(texts.select(F.col("id").alias("b"), F.col("text").alias("text_b")), "b").select("a", "b", "text_a", "text_b")

    def confirm(batches):
        last_id, last_set = None, None
        for batch in batches:
            for lo in range(0, batch.num_rows, 256):
                part = batch.slice(lo, 256)
                mine = [s for sets in shingle_sets(part.column(2), n) for s in sets]
                ids = part.column(1).to_pylist()
                heads = [i for i, x in enumerate(ids) if (x != last_id if not i else x != ids[i - 1])]
                theirs = iter([s for sets in shingle_sets(part.column(3).take(pa.array(heads, pa.int64())), n) for s in sets])
                hits = []
                for i, s in enumerate(mine):
                    if ids[i] != last_id:
                        last_id, last_set = ids[i], next(theirs)
                    both_n = len(np.intersect1d(s, last_set, assume_unique=True))
                    hits.append(bool(both_n) and 100 * both_n >= percent * (len(s) + len(last_set) - both_n))
                found = part.filter(pa.array(hits, pa.bool_()))
                yield pa.RecordBatch.from_arrays([found.column(0), found.column(1)], names=["a", "b"])
            release()

    return both.mapInArrow(confirm, "a bigint, b bigint").distinct()


def near_duplicates(docs: DataFrame, n: int = 5, percent: int = 80) -> DataFrame:
    """``(doc_id, n_shingles, component_id, kept)``, one row for each row of ``docs(doc_id, text)``.

    Documents with ``100 * |A & B| >= percent * |A | B|`` are linked; ``component_id`` is the least
    doc_id reachable over links; ``kept`` marks the document that stays for its component.
    """
    rows, names = identified(docs.select("doc_id", "text"), "node")
    marked = _marked(rows, n, percent).select("doc_id", "n_shingles", "component", (F.col("node") == F.col("component")).alias("kept"))
    if names is None:
        return marked.select("doc_id", "n_shingles", F.col("component").alias("component_id"), "kept")
    names = names.select(F.col("node").alias("component"), F.col("doc_id").alias("component_id"))
    return marked.join(names, "component").select("doc_id", "n_shingles", "component_id", "kept")


def _marked(docs: DataFrame, n: int, percent: int) -> DataFrame:
    """``(node, doc_id, n_shingles, component)``, one row for each row of ``docs(node, doc_id, text)``."""
    scratch: list[DataFrame] = []

    def kept(df: DataFrame, label: str) -> DataFrame:
        scratch.append(written(df, label))
        return scratch[-1]

    signed = written(signatures(docs, n), "signatures")
    full = signed.where("n_shingles > 0")
    same = kept(full.groupBy("digest").agg(F.min("node").alias("rep")), "same-sets")
    nodes = kept(
        full.join(same, "digest").where("node = rep").dropDuplicates(["rep"]).select("rep", F.col("n_shingles").alias("n"), *_SIG, *_ODD, "bands"),
        "nodes",
    )
    slim = nodes.select("rep", "n", *_SIG, *_ODD)

    def side(prefix: str) -> DataFrame:
        return slim.select(F.col("rep").alias(prefix[0]), *(F.col(c).alias(f"{prefix}{c}") for c in ("n", *_SIG, *_ODD)))

    links, comps = None, None
    for pick in (F.min, F.max):
        placed = nodes.select("rep", "bands").withColumn("comp", F.col("rep"))
        if comps is not None:
            placed = nodes.select("rep", "bands").join(comps, F.col("rep") == F.col("id"), "left").select("rep", "bands", F.coalesce("comp", "rep").alias("comp"))
        buckets = placed.select("rep", "comp", F.explode("bands").alias("key"))
        hubs = buckets.groupBy("key").agg(pick(F.struct("rep", "comp")).alias("hub"), F.min("comp").alias("lo"), F.max("comp").alias("hi")).where("lo <> hi")
        hubs = kept(hubs.select("key", F.col("hub.rep").alias("hub"), F.col("hub.comp").alias("hub_comp")), "hubs")
        stars = buckets.join(hubs, "key").where("comp <> hub_comp").groupBy(F.col("rep").alias("a")).agg(pick("hub").alias("b"))
        likely = kept(stars, "stars").join(side("a_"), "a").join(side("b_"), "b").where(_plausible(percent)).select("a", "b")
        found = kept(_confirmed(likely, docs, n, percent), "links")
        settle(docs.sparkSession)
        links = found if links is None else links.unionByName(found)
        comps = kept(components(links, "a", "b"), "components")

    placed = nodes.join(comps, F.col("rep") == F.col("id"), "left").select("rep", "n", *_SIG, *_ODD, "bands", F.coalesce("comp", "rep").alias("comp"))
    placed = kept(placed, "placed")
    mixed = (
        placed.select(F.explode("bands").alias("key"), "comp")
        .groupBy("key")
        .agg(F.min("comp").alias("lo"), F.max("comp").alias("hi"), F.count(F.lit(1)).alias("size"))
        .where("lo <> hi")
    )
    mixed = kept(mixed.select("key", F.ceil(F.col("size") / BLOCK).cast("int").alias("blocks")), "mixed")
    brief = F.transform("bands", lambda k: F.shiftright(k, 32).cast("int"))
    asked = placed.select("rep", F.posexplode("bands").alias("band", "key")).join(mixed, "key")
    asked = kept(asked.withColumn("block", F.pmod(F.xxhash64("rep"), F.col("blocks")).cast("int")), "asked")
    members = asked.join(placed.select("rep", "n", *_SIG, *_ODD, "comp", brief.alias("brief")), "rep")
    every = F.sequence(F.lit(0), F.col("blocks") - 1)

    def dealt(prefix: str, mine: str, other: str) -> DataFrame:
        named = [F.col(c).alias(f"{prefix}{c}") for c in ("rep", "n", *_SIG, *_ODD, "comp", "brief")]
        return members.select("key", "band", *named, F.col("block").alias(mine), F.explode(every).alias(other)).where("i <= j")

    shared = F.zip_with("a_brief", "b_brief", lambda x, y: x == y)
    cross = (
        dealt("a_", "i", "j")
        .join(dealt("b_", "j", "i"), ["key", "band", "i", "j"])
        .where((F.col("a_comp") != F.col("b_comp")) & ((F.col("i") < F.col("j")) | (F.col("a_rep") < F.col("b_rep"))) & _plausible(percent))
        .where(F.array_position(shared, True) == F.col("band") + 1)
        .select(F.greatest("a_rep", "b_rep").alias("a"), F.least("a_rep", "b_rep").alias("b"))
        .distinct()
    )
    more = kept(_confirmed(cross, docs, n, percent), "cross-links")
    if not more.isEmpty():
        comps = kept(components(links.unionByName(more), "a", "b"), "components")
    ends = written(same.join(comps, F.col("rep") == F.col("id"), "left").select("digest", F.coalesce("comp", "rep").alias("comp")), "ends")
    for table in scratch:
        dropped(table)
    out = signed.select("node", "doc_id", "n_shingles", "digest").join(ends, "digest", "left")
    return out.select("node", "doc_id", "n_shingles", F.coalesce("comp", "node").alias("component"))


def deduplicated(docs: DataFrame, n: int = 5, percent: int = 80) -> DataFrame:
    """The rows of ``docs`` that stay, one document for each component, with their columns.

    Of rows with equal doc_id and text the least by all columns stays.
    """
    rows, names = identified(docs, "_row")
    marked = _marked(rows.select(F.col("_row").alias("node"), "doc_id", "text"), n, percent)
    gone = marked.where("node <> component").select(F.col("node").alias("_row")).distinct()
    left = rows.join(gone, "_row", "left_anti")
    if names is None:
        return left.select(*docs.columns)
    one = left.groupBy("_row").agg(F.min(F.struct(*(F.col(f"`{c}`") for c in docs.columns))).alias("_one"))
    return one.select(*(F.col(f"_one.`{c}`") for c in docs.columns))
