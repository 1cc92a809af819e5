"""Equal orders kept once: the same results as with every order, whatever the size of the tables."""

from collections import Counter

import pytest

from edgemine import workloads
from edgemine.operators import overlap
from edgemine.plans.miner import mine
from edgemine.sources import builders

LINE = "l_orderkey long, l_partkey long, l_suppkey long, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp"


@pytest.fixture
def tables(spark, monkeypatch):
    """Forty orders of three kinds, one of which has lines that only their quantity tells apart; an order without lines, lines without an order."""
    orders = [(o, "12"[o % 3 == 0]) for o in range(40)] + [(90, "1")]
    lines = []
    for o in [*range(40), 91]:
        flags = ("A", "R", "A", "R", "A") if o % 3 == 0 else ("R", "R", "A") if o % 3 == 1 else ("A", "R", "R", "A")
        for i, flag in enumerate(flags):
            lines.append((o, 5, 6, 1 if o % 3 == 2 else i, float(i), 0.0, 0.0, 0.0, flag, "F", None))
    found = {"orders": spark.createDataFrame(orders, "o_orderkey long, o_orderpriority string"), "lineitem": spark.createDataFrame(lines[::-1], LINE)}
    monkeypatch.setattr(builders, "table", lambda spark, sf_dir, name: found[name])
    monkeypatch.setattr(workloads, "_scale", lambda spark, sf_dir: 0.0)


def test_equal_orders_are_kept_once(spark, tables):
    copies = builders.order_ring_classes(spark, "").copies
    assert Counter(r.copies for r in copies.collect()) == Counter([14, 13, 13, 1, 1])


@pytest.mark.parametrize("kind", ["upper", "exact", "greedy"])
def test_mining_classes_gives_what_mining_every_order_gives(spark, tables, kind):
    graphs = builders.order_rings(spark, ""), builders.order_ring_classes(spark, "")
    whole, classes = (mine(g, 20, support=kind, max_edges=4).fingerprint() for g in graphs)
    assert whole == classes and not whole.startswith("0-")


def test_disjoint_check_looks_at_a_class_once_and_counts_every_order(spark, tables, monkeypatch):
    seen, real = [], overlap.disjoint_violations

    def twice(chosen):
        seen.append(chosen.select("comp").distinct().count())
        return real(chosen.unionByName(chosen.where("comp = 0")))

    assert workloads.disjoint_check(spark, "").collect() == [(0,)]
    monkeypatch.setattr(overlap, "disjoint_violations", twice)
    (row,) = workloads.disjoint_check(spark, "").collect()
    assert seen == [4] and row.violations > 0 and row.violations % 14 == 0


def mined_alike(spark, monkeypatch, name):
    """A query's rows, once from classes (which it must ask for) and once from every order."""
    monkeypatch.setattr(workloads, "_scale", lambda spark, sf_dir: 0.0016)  # a threshold of 40
    asked = []

    def build(whole):
        def of(graph):
            asked.append(graph)
            return builders.order_rings if whole else (builders.GRAPHS | builders.CLASSES)[graph]

        return of

    out = []
    for whole in (False, True):
        monkeypatch.setattr(workloads, "_build", build(whole))
        out.append(Counter(workloads.queries()[name](spark, "").collect()))
    assert out[0] == out[1] and out[0] and set(asked) == {"order_ring_classes"}


def test_exact_rings(spark, tables, monkeypatch):
    mined_alike(spark, monkeypatch, "mine_exact_order_rings")


def test_triangles(spark, tables, monkeypatch):
    mined_alike(spark, monkeypatch, "triangle_order_rings")


def test_support_gap(spark, tables, monkeypatch):
    mined_alike(spark, monkeypatch, "support_gap")


def test_greedy_rings(spark, tables, monkeypatch):
    mined_alike(spark, monkeypatch, "mine_greedy_order_rings")


def test_upper_rings(spark, tables, monkeypatch):
    mined_alike(spark, monkeypatch, "mine_upper_order_rings")
