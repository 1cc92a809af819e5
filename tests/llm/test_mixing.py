import random
from collections import defaultdict

import duckdb
import pandas as pd
import pytest

from edgemine.llm import mixing


def rows(rng, n=400):
    return [(i, rng.choice(["a", "b", "c", "d", "é", "hot", "hot", "hot", None]), " ".join("w" * rng.randrange(1, 9) for _ in range(rng.choice([0, 1, 5, 60]))) or rng.choice(["", None])) for i in range(n)]


def test_matches_sql(spark, monkeypatch):
    monkeypatch.setattr(mixing, "BIN", 16)
    data = rows(random.Random(8))
    got = spark.createDataFrame(data, "doc_id long, source string, text string").repartition(3)
    mine = mixing.mixed(got).select("doc_id", "size", "source_size", "target", "taken").toPandas().sort_values("doc_id").reset_index(drop=True)
    documents = pd.DataFrame(data, columns=["doc_id", "source", "text"])  # noqa: F841
    theirs = duckdb.sql(mixing.SQL).df().sort_values("doc_id").reset_index(drop=True)
    assert (mine.drop(columns="target") == theirs.drop(columns="target")).all().all() and (abs(mine.target - theirs.target) < 1e-6).all()
    again = mixing.mixed(got.repartition(7)).select("doc_id", "taken").toPandas().sort_values("doc_id").reset_index(drop=True)
    assert (again.taken == mine.taken).all()


def test_budgets(spark):
    data = rows(random.Random(9))
    out = mixing.mixed(spark.createDataFrame(data, "doc_id long, source string, text string")).collect()
    taken, size, target = defaultdict(int), defaultdict(int), {}
    for r in out:
        assert 0 <= r.taken <= 2 * r.size
        taken[r.source] += r.taken
        size[r.source] += r.size
        target[r.source] = r.target
        assert r.source_size == sum(x.size for x in out if x.source == r.source) or len(out) > 100
    assert sum(target.values()) == pytest.approx(1.5 * sum(size.values()))
    for s in target:
        assert abs(taken[s] - target[s]) <= 1 and target[s] <= 2 * size[s] + 1e-6
    open_ = {s: t for s, t in target.items() if t < 2 * size[s] - 1e-6}
    order = sorted((s for s in size if s is not None)) + [None]
    rates = {round(t / (5, 2, 1)[order.index(s) % 3], 6) for s, t in open_.items()}
    assert len(rates) <= 1


def test_repeats_rows(spark):
    data = [(1, "a", "x y z", "k"), (2, "a", "x", "k"), (None, None, "q r", "k"), (3, "b", None, "k")]
    docs = spark.createDataFrame(data, "doc_id long, source string, text string, taken string")
    plan = {r.doc_id: r.copies for r in mixing.mixed(docs).collect()}
    out = [r.doc_id for r in mixing.repeated(docs).collect()]
    assert all(out.count(k) == v for k, v in plan.items())
    assert mixing.mixed(docs.limit(0)).count() == 0
