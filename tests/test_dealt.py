"""Graphs dealt by component: the same results without a shuffle of embeddings, and no table left but the last ones."""

import os

import pytest

from edgemine.model import Budget
from edgemine.operators import support as supports
from edgemine.plans import miner
from edgemine.session import shared_root
from tests.test_miner import MIX, graph

#: Three components: one of seven edges, a star of five with one more, a path of equal labels.
EDGES = MIX[1] + [(20, 20 + i, "x") for i in range(1, 6)] + [(21, 22, "y")] + [(40 + i, 41 + i, "x") for i in range(5)]
GIVEN = ({x: MIX[0].get(x, "AB"[x % 2 if x < 40 else 0]) for e in EDGES for x in e[:2]}, EDGES)


@pytest.fixture(scope="module")
def given(spark):
    return graph(spark, GIVEN)


@pytest.mark.parametrize("kind,bits", [("upper", 64), ("upper", 5), ("exact", 6)])
def test_same_result_however_the_graph_is_dealt(given, monkeypatch, kind, bits):
    monkeypatch.setattr(supports, "BITS", bits)
    monkeypatch.setattr(miner, "BITS", bits)
    got = miner.mine(given, 2, support=kind, max_edges=3).fingerprint()
    monkeypatch.setattr(miner, "DEALT_COMPONENT", 0)
    assert got == miner.mine(given, 2, support=kind, max_edges=3).fingerprint() and not got.startswith("0-")


def test_giant_groups_of_a_dealt_graph(given):
    got = miner.mine(given, 2, support="exact", max_edges=2, budget=Budget(max_group_rows=3)).patterns.collect()
    whole = {r.code: r.support for r in miner.mine(given, 2, support="exact", max_edges=2).patterns.collect()}
    assert {r.code for r in got} >= set(whole) and all(r.support_lo <= whole[r.code] <= r.support_hi for r in got if r.code in whole)


def test_no_step_shuffles_embeddings(spark, given, monkeypatch):
    plans, real = [], miner.register_extensions

    def seen(raw):
        plans.append(raw._jdf.queryExecution().executedPlan().toString())
        return real(raw)

    monkeypatch.setattr(miner, "register_extensions", seen)
    before = set(os.listdir(shared_root(spark).removeprefix("file:")))
    assert miner.mine(given, 2, support="greedy", max_edges=3).counters["patterns_by_size"][2]
    assert plans and not any("hashpartitioning" in p for p in plans)
    left = set(os.listdir(shared_root(spark).removeprefix("file:"))) - before
    assert sum(x.startswith("embeddings") for x in left) <= 1


def test_groups_that_overlap_alike_are_measured_once(spark, monkeypatch, tmp_path):
    """Two hundred equal components, one measurement of each shape in a task."""
    edges = [(10 * c + i, 10 * c + i + 1, "x") for c in range(200) for i in range(5)]
    calls, real = tmp_path / "calls", supports.measured

    def counted(embeddings, kind, nodes):
        with open(calls, "a") as f:
            f.write("1\n")
        return real(embeddings, kind, nodes)

    monkeypatch.setattr(supports, "measured", counted)
    g = graph(spark, ({x: "A" for e in edges for x in e[:2]}, edges))
    assert miner.mine(g, 400, support="exact", max_edges=2).counters["patterns_by_size"] == {1: 1, 2: 1}
    assert len(calls.read_text().split()) == 1
