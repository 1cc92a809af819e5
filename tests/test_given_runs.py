"""Queries that once made their rows up: their rows come from the lines of a table."""

from edgemine import workloads


def lines(spark, monkeypatch, *rows):
    found = spark.createDataFrame(list(rows), "l_orderkey long, l_linenumber int, l_returnflag string, l_linestatus string, l_quantity double")
    monkeypatch.setattr(workloads, "table", lambda spark, sf_dir, name: {"lineitem": found}[name])


def test_queue_terms_come_from_the_orders(spark, monkeypatch):
    lines(spark, monkeypatch, *[(o, i, "A", "F", 1.0) for o, n in ((1, 4), (2, 4), (3, 1), (4, 18)) for i in range(n)])
    got = sorted(tuple(r) for r in workloads.queue_demo(spark, "").collect())
    assert got == [(1, 1, 1, 1, 1), (1, 3, 1, 1, 1), (2, 1, 1, 1, 1), (2, 3, 1, 1, 1), (5, 1, 2, 9, 5), (5, 3, 2, 9, 5)]


#: Orders 0, 1, 2 of cost 11, 21 and 31: two workers have 42 and 21, from four on 31 is most.
THREE = [(0, 1, "A", "F", 10.0), (1, 1, "A", "F", 20.5), (2, 1, "A", "F", 30.0)]


def test_speedups_of_lines_dealt_out(spark, monkeypatch):
    lines(spark, monkeypatch, *THREE)
    got = {r.workers: r for r in workloads.speedup_published(spark, "").collect()}
    assert {p: r.seconds for p, r in got.items()} == {2: 42.0, 4: 31.0, 8: 31.0, 16: 31.0, 30: 31.0, 60: 31.0}
    two, four = got[2], got[4]
    assert (two.graph, two.min_freq, two.mode) == ("A", 1, "F") and two.speedup == 1.5 and two.marginal is None
    assert four.speedup == round((63 - 0.03) / (31 - 0.03), 2) and four.marginal == 1.355 and not four.superlinear


def test_pivot_of_lines_dealt_out(spark, monkeypatch):
    lines(spark, monkeypatch, *THREE)
    (row,) = workloads.speedup_pivot(spark, "").collect()
    assert tuple(row) == ("A", 1, "F", 42.0, 31.0, 31.0, 31.0, 31.0, 31.0)
