import random
from itertools import combinations, permutations

from edgemine.functions import independent as ind
from edgemine.functions.canonical import canonical, canonicalize, code_from_text, code_text, graph_of, is_generating_parent, orbits


def least_by_permutation(labels, edges):
    """Another canonical form: the least edge list over all vertex orders."""
    best = None
    for p in permutations(range(len(labels))):
        form = (tuple(labels[p.index(i)] for i in range(len(labels))), tuple(sorted((min(p[u], p[v]), max(p[u], p[v]), e) for u, v, e in edges)))
        best = form if best is None or form < best else best
    return best


def random_graph(rng, n, extra):
    edges = {(rng.randrange(v), v): rng.randrange(2) for v in range(1, n)}
    for _ in range(extra):
        u, v = sorted(rng.sample(range(n), 2))
        edges.setdefault((u, v), rng.randrange(2))
    return tuple(rng.randrange(2) for _ in range(n)), tuple((u, v, e) for (u, v), e in edges.items())


def test_codes_separate_classes():
    rng = random.Random(1)
    by_code, by_form = {}, {}
    for _ in range(300):
        labels, edges = random_graph(rng, rng.randrange(2, 6), rng.randrange(3))
        code, form = canonical(labels, edges).code, least_by_permutation(labels, edges)
        assert by_code.setdefault(code, form) == form and by_form.setdefault(form, code) == code
        assert canonical(*graph_of(code)).code == code and code_from_text(code_text(code)) == code


def test_relabelled_vertices_and_mapping():
    rng = random.Random(2)
    for _ in range(100):
        labels, edges = random_graph(rng, 5, 2)
        p = list(range(5))
        rng.shuffle(p)
        other = tuple(labels[p.index(i)] for i in range(5)), tuple((p[u], p[v], e) for u, v, e in edges)
        a, b = canonical(labels, edges), canonical(*other)
        assert a.code == b.code and a.orbits == b.orbits
        for (i, j, li, le, lj), e in zip(a.code, a.edges):
            u, v, w = edges[e]
            assert {a.vertices[i], a.vertices[j]} == {u, v} and w == le and labels[a.vertices[i]] == li and labels[a.vertices[j]] == lj


def test_each_child_has_one_generating_parent():
    rng = random.Random(3)
    for _ in range(80):
        labels, edges = random_graph(rng, 4, 2)
        child = canonical(labels, edges).code
        if len(child) < 2:
            continue
        parents = set()
        for drop in range(len(edges)):
            rest = [e for i, e in enumerate(edges) if i != drop]
            used = sorted({x for u, v, _ in rest for x in (u, v)})
            at = {x: i for i, x in enumerate(used)}
            try:
                parents.add(canonical(tuple(labels[x] for x in used), tuple((at[u], at[v], e) for u, v, e in rest)).code)
            except ValueError:
                pass
        assert [is_generating_parent(p, child) for p in parents].count(True) == 1


def test_orbits():
    assert orbits(canonical((0, 0, 0), ((0, 1, 0), (1, 2, 0), (0, 2, 0))).code) == (0, 0, 0)
    assert orbits(canonical((0, 0, 0, 0), ((0, 1, 0), (1, 2, 0), (2, 3, 0))).code).count(0) == 2
    star = canonicalize(((0, 1, 0, 0, 1), (0, 2, 0, 0, 1)), 1, 0, 0, 1)
    assert star.orbits == (0, 0, 0)


def test_independent_sets():
    rng = random.Random(4)
    for _ in range(60):
        emb = [tuple(rng.sample(range(9), 2)) for _ in range(rng.randrange(1, 12))]
        emb = list({tuple(sorted(e)) for e in emb})
        near = ind.conflicts(emb)
        best = ind.brute_force(near)
        assert ind.measured(emb, "exact") == (best, best)
        low = ind.measured(emb, "greedy")[0]
        chosen = ind.greedy(near)
        assert all(b not in near[a] for a, b in combinations(chosen, 2))
        assert all(set(chosen) & (near[i] | {i}) for i in range(len(emb)))
        assert low <= best <= ind.measured(emb, "matching")[1] and best <= ind.measured(emb, "cover")[1]


def test_greedy_gap():
    names = "vabcpqrs"
    pairs = [("v", x) for x in "abc"] + [(x, y) for x in "abc" for y in "pqrs"] + list(combinations("pqrs", 2))
    assert len(pairs) == 21
    near = [{names.index(b if a == x else a) for a, b in pairs if x in (a, b)} for x in names]
    assert len(ind.greedy(near)) == 2 and ind.maximum(near) == (3, 3)
    low, high = ind.maximum(near, nodes=0)  # out of nodes: an interval, not a guess
    assert low == 2 < 3 <= high
