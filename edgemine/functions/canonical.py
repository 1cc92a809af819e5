"""Canonical codes of small labelled graphs: the least depth-first edge code.

A code is a tuple of (i, j, label of i, edge label, label of j); positions count from 0 in
discovery order.  Every prefix of a least code is the least code of a connected pattern, so
the code without its last entry names the one generating parent.  All traversals that
reach the least code are kept to its end: they are the automorphisms.
"""

from __future__ import annotations

import hashlib
from dataclasses import dataclass
from functools import lru_cache

Code = tuple[tuple[int, int, int, int, int], ...]


@dataclass(frozen=True)
class Canonical:
    code: Code
    vertices: tuple[int, ...]  # canonical position -> given vertex
    edges: tuple[int, ...]  # canonical edge -> given edge
    orbits: tuple[int, ...]  # canonical edge -> least edge of its orbit


def _next(walk, adjacency, labels):
    """Possible next entries of a partial traversal, each with its rank among them."""
    order, place, used, right = walk
    tip = right[-1]
    for nbr, edge, le in adjacency[order[tip]]:
        if edge not in used and nbr in place and place[nbr] in right:
            j = place[nbr]
            yield (0, j, le, 0), (tip, j, labels[order[tip]], le, labels[nbr]), edge, nbr
    for i in reversed(right):
        for nbr, edge, le in adjacency[order[i]]:
            if nbr not in place:
                yield (1, -i, le, labels[nbr]), (i, len(order), labels[order[i]], le, labels[nbr]), edge, nbr


def canonical(labels: tuple[int, ...], edges: tuple[tuple[int, int, int], ...]) -> Canonical:
    """Least code of a connected graph: ``edges`` are (u, v, label) over vertices 0.."""
    adjacency: dict[int, list] = {v: [] for v in range(len(labels))}
    for e, (u, v, le) in enumerate(edges):
        adjacency[u].append((v, e, le))
        adjacency[v].append((u, e, le))
    starts = [((labels[a], le, labels[b]), a, b, e) for e, (u, v, le) in enumerate(edges) for a, b in ((u, v), (v, u))]
    least = min(s[0] for s in starts)
    code = [(0, 1, *least)]
    walks = [((a, b), {a: 0, b: 1}, (e,), (0, 1)) for key, a, b, e in starts if key == least]
    while len(code) < len(edges):
        best, grown = None, []
        for walk in walks:
            for rank, entry, edge, nbr in _next(walk, adjacency, labels):
                if best is None or rank < best[0]:
                    best, grown = (rank, entry), []
                if rank == best[0]:
                    order, place, used, right = walk
                    if entry[1] == len(order):
                        right = (*right[: right.index(entry[0]) + 1], len(order))
                        order, place = (*order, nbr), place | {nbr: len(order)}
                    grown.append((order, place, (*used, edge), right))
        if best is None:
            raise ValueError("the graph is not connected")
        code.append(best[1])
        walks = grown
    base = walks[0]
    at = {edge: q for q, edge in enumerate(base[2])}
    orbit = list(range(len(edges)))
    for walk in walks:
        for q, edge in enumerate(walk[2]):
            a, b = orbit[q], orbit[at[edge]]
            if a != b:
                low = min(a, b)
                orbit = [low if x in (a, b) else x for x in orbit]
    return Canonical(tuple(code), base[0], base[2], tuple(orbit))


def graph_of(code: Code) -> tuple[tuple[int, ...], tuple[tuple[int, int, int], ...]]:
    labels: dict[int, int] = {}
    for i, j, li, _, lj in code:
        labels[i], labels[j] = li, lj
    return tuple(labels[i] for i in range(len(labels))), tuple((i, j, le) for i, j, _, le, _ in code)


@lru_cache(maxsize=500_000)
def canonicalize(parent: Code, from_pos: int, to_pos: int, elabel: int, nlabel: int) -> Canonical:
    """The child of a canonical parent by one edge; positions count from 1, ``to_pos`` 0 is a new vertex."""
    labels, edges = graph_of(parent)
    if to_pos:
        return canonical(labels, (*edges, (from_pos - 1, to_pos - 1, elabel)))
    return canonical((*labels, nlabel), (*edges, (from_pos - 1, len(labels), elabel)))


def is_generating_parent(parent: Code, child: Code) -> bool:
    return child[:-1] == parent


@lru_cache(maxsize=500_000)
def last_edges(child: Code) -> tuple[int, ...]:
    """Positions of the edges without which a pattern is its generating parent: those that an embedding can have got last."""
    labels, edges = graph_of(child)
    out = []
    for q in range(len(edges)):
        rest = edges[:q] + edges[q + 1 :]
        place = {v: i for i, v in enumerate(sorted({v for i, j, _ in rest for v in (i, j)}))}
        try:
            without = canonical(tuple(labels[v] for v in place), tuple((place[i], place[j], le) for i, j, le in rest)).code
        except ValueError:  # falls apart
            continue
        if without == child[:-1]:
            out.append(q)
    return tuple(out)


@lru_cache(maxsize=100_000)
def orbits(code: Code) -> tuple[int, ...]:
    return canonical(*graph_of(code)).orbits


def code_text(code: Code) -> str:
    return ";".join(",".join(map(str, e)) for e in code)


def code_from_text(text: str) -> Code:
    return tuple(tuple(map(int, e.split(","))) for e in text.split(";"))


def named_text(code: Code, names: dict[str, dict[int, str]]) -> str:
    """The code with label names instead of numbers."""
    return ";".join(f"{i},{j},{names['v'][a]},{names['e'][e]},{names['v'][b]}" for i, j, a, e, b in code)


def pattern_id(code: Code) -> int:
    return int.from_bytes(hashlib.blake2b(code_text(code).encode(), digest_size=8).digest(), "big") >> 1
