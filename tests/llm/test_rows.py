"""Rows without a doc_id, with one doc_id and several texts, and repeated rows, whichever way they are dealt to tasks."""

import random

import pytest

from edgemine.llm import mixing, near_dup, repeats
from edgemine.llm.rows import identified
from tests.llm.test_near_dup import brute as near_brute
from tests.llm.test_repeats import brute as repeat_brute


def clashing_rows(seed):
    rng = random.Random(seed)
    vocabulary = [f"w{i}" for i in range(60)]
    base = [" ".join(rng.choice(vocabulary) for _ in range(40)) for _ in range(8)]
    texts = base + [f"{t} more" for t in base] + [" ".join(reversed(t.split())) for t in base[:3]] + ["", None, "one"]
    rows = [(rng.choice([1, 1, 1, 2, 3, 9, None, None]), t) for t in texts for _ in range(2)]
    return rows + rows[:5]


def numbered(spark, rows):
    """The distinct rows with the numbers that decide their order."""
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got, _ = identified(df, "n")
    return sorted({(r.n, r.doc_id, r.text or "") for r in got.collect()}, key=lambda x: x[0])


def test_numbers_follow_doc_ids_and_texts(spark):
    rows = clashing_rows(1)
    order = numbered(spark, rows)
    assert len(order) == len({(i, t or "") for i, t in rows}) and len({n for n, *_ in order}) == len(order)
    ids = [i for _, i, _ in order]
    assert ids == sorted(ids, key=lambda i: (i is None, i or 0))
    plain, names = identified(spark.createDataFrame([(5, "a"), (2, "a")], "doc_id long, text string"))
    assert names is None and {r._row for r in plain.collect()} == {2, 5}
    with pytest.raises(ValueError):
        identified(plain)


@pytest.mark.parametrize("parts", [1, 3, 7])
def test_near_duplicates_lose_no_link(spark, parts):
    rows = clashing_rows(2)
    order = numbered(spark, rows)
    want = near_brute([(n, t) for n, _, t in order], 2, 80)
    doc = {n: i for n, i, _ in order}
    expected = {(i, t): (want[n][0], doc[want[n][1]], n == want[n][1]) for n, i, t in order}
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(parts)
    got = near_dup.near_duplicates(df, 2).collect()
    assert len(got) == len(rows)
    assert sorted(map(str, ((r.doc_id, r.n_shingles, r.component_id, r.kept) for r in got))) == sorted(str((i, *expected[i, t or ""])) for i, t in rows)
    left = near_dup.deduplicated(df.withColumn("source", df.text), 2).collect()
    assert sorted(map(str, ((r.doc_id, r.text or "") for r in left))) == sorted(str(k) for k, v in expected.items() if v[2])


@pytest.mark.parametrize("parts", [1, 3, 7])
def test_repeats_of_clashing_documents(spark, parts):
    rows = clashing_rows(3)
    order = numbered(spark, rows)
    want = repeat_brute([(n, t) for n, _, t in order], 100)
    kept = {(i, t): want[n] for n, i, t in order}
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(parts)
    got = sorted(str((r.doc_id, r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256)) for r in repeats.without_repeats(df, digest=True).collect())
    assert got == sorted(str((i, *kept[i, t or ""])) for i, t in rows)


def test_mix_uses_each_row_as_planned(spark):
    rng = random.Random(5)
    rows = [(rng.choice([1, 2, None]), rng.choice("ab"), " ".join("w" * rng.randrange(1, 9) for _ in range(rng.choice([1, 5, 9])))) for _ in range(40)]
    rows = rows + rows[:12] + [(3, "a", None), (3, "b", "")]
    schema = "doc_id long, source string, text string"
    for parts in (1, 3, 7):
        docs = spark.createDataFrame(rows, schema).repartition(parts)
        plan = {}
        for r in mixing.mixed(docs.withColumn("t", docs.text), marks=("t",)).collect():
            key = (r.doc_id, r.source, r.t)
            plan[key] = plan.get(key, 0) + r.copies
        got = {}
        for r in mixing.repeated(docs).collect():
            key = (r.doc_id, r.source, r.text)
            got[key] = got.get(key, 0) + 1
        assert got == {k: n for k, n in plan.items() if n}
    with pytest.raises(ValueError):
        mixing.repeated(docs.withColumn("_copies", docs.doc_id))


def test_bins_stay_small_for_texts_without_spaces(spark, monkeypatch):
    from pyspark.sql import functions as F

    monkeypatch.setattr(mixing, "BIN", 64)
    docs = spark.range(6000).select(F.col("id").alias("doc_id"), F.lit("s").alias("source"), F.when(F.col("id") % 3 == 0, F.lit("x" * 5000)).otherwise("a few short words").alias("text"))
    sizes = mixing.sized(docs)
    steps = -(-6000 * mixing.DENSEST // mixing.BIN)
    most = sizes.groupBy(F.floor(steps * F.log(-F.col("key")))).count().agg(F.max("count")).first()[0]
    assert most < 2 * mixing.BIN
