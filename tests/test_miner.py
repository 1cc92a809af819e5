from itertools import combinations

import pytest

from edgemine.functions import independent as ind
from edgemine.functions.canonical import canonical, code_text
from edgemine.model import Budget, BudgetExceeded, ParallelPolicy, assert_schema
from edgemine.operators import overlap
from edgemine.operators import support as supports
from edgemine.plans.miner import live_edges, mine
from edgemine.sources.builders import GRAPHS, from_pairs
from edgemine.workloads import _level

MIX = ({1: "A", 2: "B", 3: "B", 4: "C", 5: "B", 6: "A"}, [(1, 2, "x"), (1, 3, "x"), (2, 4, "y"), (3, 4, "y"), (1, 5, "x"), (4, 5, "y"), (5, 6, "x")])
K4 = ({i: "A" for i in range(1, 5)}, [(a, b, "x") for a, b in combinations(range(1, 5), 2)])


def graph(spark, given):
    labels, edges = given
    return from_pairs(spark, spark.createDataFrame(list(labels.items()), "vid bigint, name string"), spark.createDataFrame(edges, "src bigint, dst bigint, name string"))


def brute(given, most):
    """Embeddings by code from all connected edge subsets, with label numbers by sorted name."""
    labels, edges = given
    v, e = ({x: i for i, x in enumerate(sorted(set(names)))} for names in (labels.values(), [n for *_, n in edges]))
    out = {}
    for k in range(1, most + 1):
        for pick in combinations(range(len(edges)), k):
            used = sorted({x for i in pick for x in edges[i][:2]})
            at = {x: i for i, x in enumerate(used)}
            try:
                code = canonical(tuple(v[labels[x]] for x in used), tuple((at[edges[i][0]], at[edges[i][1]], e[edges[i][2]]) for i in pick)).code
            except ValueError:
                continue
            out.setdefault(code, []).append(pick)
    return out


def found(result):
    return {(r.code, r.n_emb, r.support) for r in result.patterns.collect()}


@pytest.mark.parametrize("given,f", [(MIX, 2), (MIX, 1), (K4, 1)])
def test_exact_against_brute_force(spark, given, f):
    most = 3
    want = {(code_text(c), len(m), n) for c, m in brute(given, most).items() if (n := ind.measured(m, "exact")[0]) >= f}
    assert found(mine(graph(spark, given), f, support="exact", max_edges=most)) == want


def test_worked_example(spark):
    g = graph(spark, MIX)
    result = mine(g, 2, support="exact", keep_embeddings=True)
    assert result.counters == {"patterns_by_size": {1: 2, 2: 1}, "n_maps": 11}
    assert {r.k: r.live_edges for r in live_edges(result).collect()} == {1: 7, 2: 7}
    assert mine(g, 3, support="exact").counters["patterns_by_size"] == {1: 2, 2: 1}
    upper = mine(g, 2, support="upper", dedup="global").counters["patterns_by_size"]
    assert upper[3] == 2


def test_bounds_of_the_complete_graph(spark):
    patterns, rows = _level(spark, graph(spark, K4), 3)
    per = {r.pid: r for r in supports.plain_bounds(rows, patterns).collect()}
    exact = {r.pid: r.low for r in supports.support(rows, patterns, "exact").collect()}
    got = sorted((per[p.pid]["count"], exact[p.pid], per[p.pid].budget, per[p.pid].image) for p in patterns)
    assert got == [(4, 1, 2, 2), (4, 1, 2, 2), (12, 2, 2, 3)]
    for bounds in (("matching",), ("degree",), ("cover",), ("count", "budget", "image", "matching", "degree", "cover")):
        high = {r.pid: r.high for r in supports.support(rows, patterns, "upper", bounds=bounds).collect()}
        assert all(high[p] >= exact[p] for p in exact)
    triangle = next(p.pid for p in patterns if len({x for i, j, *_ in p.code for x in (i, j)}) == 3)
    for b in ("matching", "cover"):
        assert {r.pid: r.high for r in supports.support(rows, patterns, "upper", bounds=(b,)).collect()}[triangle] == 2


def test_modes_orders_and_schedules_agree(spark):
    g = graph(spark, MIX)
    base = mine(g, 1, support="exact", max_edges=3).fingerprint()
    for policy in (ParallelPolicy(False, False, 1, "serial"), ParallelPolicy(True, False), ParallelPolicy(False, True)):
        assert mine(g, 1, support="exact", max_edges=3, parallel=policy).fingerprint() == base
    for order, schedule in (("depth", "queue"), ("depth", "static"), ("frontier", "queue")):
        again = mine(g, 1, support="exact", max_edges=3, order=order, parallel=ParallelPolicy(schedule=schedule, workers=3), budget=Budget(frontier_rows=5))
        assert again.fingerprint() == base
    assert mine(g, 1, support="exact", dedup="global", max_edges=3).fingerprint() == base


def test_edge_cases(spark):
    none = from_pairs(spark, spark.createDataFrame([(1, "A")], "vid bigint, name string"), spark.createDataFrame([], "src bigint, dst bigint, name string"))
    assert mine(none, 1).counters == {"patterns_by_size": {}, "n_maps": 0}
    g = graph(spark, ({1: "A", 2: "A"}, [(1, 2, "x"), (2, 1, "x"), (1, 1, "x")]))
    assert found(mine(g, 1)) == {("0,1,0,0,0", 1, 1)} and not found(mine(g, 2))
    with pytest.raises(ValueError):
        mine(g, 0)
    with pytest.raises(BudgetExceeded):
        mine(graph(spark, MIX), 1, budget=Budget(max_rows_per_level=1))
    twice = {**MIX[0], **{k + 10: v for k, v in MIX[0].items()}}
    both = graph(spark, (twice, MIX[1] + [(a + 10, b + 10, n) for a, b, n in MIX[1]]))
    one = {c: s for c, _, s in found(mine(graph(spark, MIX), 1, support="exact", max_edges=2))}
    assert {c: s for c, _, s in found(mine(both, 1, support="exact", max_edges=2))} == {c: 2 * s for c, s in one.items()}


def test_null_labels(spark):
    v = spark.createDataFrame([(1, "A"), (2, None), (3, "A")], "vid bigint, name string")
    e = spark.createDataFrame([(1, 2, "x"), (1, 3, "x")], "src bigint, dst bigint, name string")
    assert from_pairs(spark, v, e, "drop").edges.count() == 1
    assert from_pairs(spark, v, e, "label").edges.count() == 2
    with pytest.raises(Exception, match="null"):
        from_pairs(spark, v, e)


def test_golden_counts(spark):
    g = GRAPHS["order_rings"](spark, "/root/testdata/sf0.001")
    assert mine(g, 25, support="exact", max_edges=3).counters["patterns_by_size"] == {1: 51, 2: 336, 3: 289}
    g = GRAPHS["dialogue_chain"](spark, "/root/testdata/sf0.001")
    assert mine(g, 2, support="exact", max_edges=4).counters["patterns_by_size"] == {1: 9, 2: 12, 3: 4}


def test_overlap_and_rounds(spark):
    patterns, rows = _level(spark, graph(spark, MIX), 2)
    assert not overlap.disjoint_violations(supports.chosen_embeddings(rows)).count()
    parts = overlap.overlap_components(rows)
    assert parts.count() == rows.count()
    exact = {r.pid: r.low for r in supports.support(rows, patterns, "exact").collect()}
    giant = {r.pid: (r.low, r.high) for r in supports.support(rows, patterns, "exact", budget=Budget(max_group_rows=2)).collect()}
    assert all(lo <= exact[p] <= hi for p, (lo, hi) in giant.items())
    settled = {r.pid: r.frequent for r in supports.decide(rows, patterns, 2).collect()}
    assert settled == {p: exact[p] >= 2 for p in exact}
    assert_schema(rows, "pid bigint, comp bigint, emap array<bigint>, vmap array<bigint>")
