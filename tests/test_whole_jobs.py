"""Registered queries against brute force on small inputs: nothing is cut by size, id or depth."""

import datetime
from collections import Counter

from edgemine import workloads
from edgemine.functions import independent as ind
from edgemine.functions.canonical import named_text
from edgemine.operators import relational
from tests.test_miner import brute, graph

#: Two paths of four edges.
PATHS = ({i: "ABCDE"[i % 10 - 1] for i in (1, 2, 3, 4, 5, 11, 12, 13, 14, 15)}, [(b + i, b + i + 1, "x") for b in (0, 10) for i in (1, 2, 3, 4)])


def test_mining_queries_have_no_size_limit(spark, monkeypatch):
    g = graph(spark, PATHS)
    monkeypatch.setattr(workloads, "_build", lambda name: lambda spark, sf_dir: g)
    monkeypatch.setattr(workloads, "_scale", lambda spark, sf_dir: 0.0)
    want = {(named_text(c, g.names()), len(m[0]), len(m), n) for c, m in brute(PATHS, 8).items() if (n := ind.measured(m, "exact")[0]) >= 2}
    assert max(k for _, k, *_ in want) == 4
    for name in ("mine_exact_order_rings", "mine_giant_supply_net", "mine_depth_dialogue"):
        got = {(r.pattern, r.k, r.n_emb, r.support) for r in workloads.queries()[name](spark, "").collect()}
        assert got == want, name


def test_lineage_of_every_event(spark, monkeypatch):
    start = datetime.datetime(2024, 1, 1)
    rows = [(100 - i, i % 2 if i < 20 else 0, start + datetime.timedelta(hours=i // 3)) for i in range(40)] + [(500, None, start), (501, 7, start)]
    events = spark.createDataFrame(rows, "event_id long, user_id long, ts timestamp").selectExpr("*", "'a' event_type", "0.0 value", "'' props")
    monkeypatch.setattr(relational, "table", lambda spark, sf_dir, name: events)
    chains = {}
    for e, u, ts in sorted(rows, key=lambda r: (r[2], r[0])):
        chains.setdefault(u, []).append(e)
    want = {e: (k, chain[0]) for chain in chains.values() for k, e in enumerate(chain)}
    got = [(r.event_id, r.steps, r.ancestor) for r in relational.pattern_lineage(spark, "").collect()]
    assert len(got) == 42 and {e: (k, a) for e, k, a in got} == want and max(k for _, k, _ in got) > 10


def test_table_function_gets_a_mined_result(spark, monkeypatch):
    g = graph(spark, PATHS)
    monkeypatch.setitem(workloads.GRAPHS, "dialogue_chain", lambda spark, sf_dir: g)
    monkeypatch.setattr(workloads, "_scale", lambda spark, sf_dir: 0.0)
    sizes = [(len(m[0]), len(m)) for m in brute(PATHS, 8).values() if ind.measured(m, "exact")[0] >= 2]
    want = {k: (n, sum(x for j, x in sizes if j == k)) for k, n in Counter(k for k, _ in sizes).items()}
    assert {r.k: (r.n_patterns, r.n_maps) for r in relational.udtf_mine(spark, "").collect()} == want == {1: (4, 8), 2: (3, 6), 3: (2, 4), 4: (1, 2)}


def test_giant_groups_are_solved_by_overlap_components(spark):
    from edgemine.model import Budget
    from edgemine.operators import support as supports

    edges = [(i, i + 1, "x") for i in range(1, 8)]
    edges += [(20, 30, "y"), (1, 20, "y"), (30, 31, "x"), (31, 32, "x"), (32, 33, "x")]
    g = graph(spark, ({x: "A" for e in edges for x in e[:2]}, edges))
    patterns, rows = workloads._level(spark, g, 2)
    whole = {r.pid: (r.n_emb, r.low, r.high) for r in supports.support(rows, patterns, "exact").collect()}
    parts = {r.pid: (r.n_emb, r.low, r.high) for r in supports.support(rows, patterns, "exact", budget=Budget(max_group_rows=6)).collect()}
    assert max(n for n, *_ in whole.values()) == 8 and all(low == high for _, low, high in whole.values()) and parts == whole


def test_frontier_steps_share_one_dealt_incidence(spark, monkeypatch):
    from edgemine.model import Budget
    from edgemine.plans import miner

    seen, real = [], miner._expand

    def expand(run, parents, rows):
        seen.append((run.inc.storageLevel.useMemory, parents[0].k))
        return real(run, parents, rows)

    g = graph(spark, PATHS)
    want = miner.mine(g, 2).fingerprint()
    monkeypatch.setattr(miner, "_expand", expand)
    got = miner.mine(g, 2, order="frontier", budget=Budget(frontier_rows=2), parallel=miner.ParallelPolicy(workers=1)).fingerprint()
    assert got == want and len(seen) == 10 and all(kept for kept, _ in seen)
    assert [k for _, k in seen] != sorted(k for _, k in seen)  # children before the seeds that wait


def test_stack_takes_what_came_last():
    from edgemine.plans import schedule

    order = []

    def work(x):
        order.append(x)
        return [10 * x, 10 * x + 1] if x < 10 else []

    assert schedule.run(None, [1, 2], work, "stack", 1) == 6 and order == [2, 21, 20, 1, 11, 10]
