"""Canonical codes, automorphisms and enumeration of small connected shapes (driver side)."""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass
from functools import lru_cache
from itertools import combinations

Edge = tuple[int, int]


def _neighbours(edges: Iterable[Edge]) -> dict[int, set[int]]:
    out: dict[int, set[int]] = {}
    for u, v in edges:
        out.setdefault(u, set()).add(v)
        out.setdefault(v, set()).add(u)
    return out


def code(edges: Iterable[Edge]) -> tuple[str, tuple[int, ...]]:
    """(code, visiting order). Two connected graphs have one code iff they are isomorphic.

    Nodes are visited one at a time, each joined to a visited one; a visit is written as
    the sorted visit numbers of the node's visited neighbours. The code is the least
    sequence. All least partial visits are grown together, and visits of the same set of
    nodes that see the rest alike are merged, so symmetric shapes stay small.
    """
    near = _neighbours(edges)
    states = [((v,), ()) for v in sorted(near)]
    for _ in range(len(near) - 1):
        grown: dict[tuple, list[tuple[tuple[int, ...], tuple]]] = {}
        for order, seq in states:
            number = {v: i for i, v in enumerate(order)}
            for v in near:
                if v not in number:
                    step = tuple(sorted(number[w] for w in near[v] if w in number))
                    if step:
                        grown.setdefault((*seq, step), []).append(((*order, v), (*seq, step)))
        best = min(grown)
        merged = {}
        for order, seq in grown[best]:
            number = {v: i for i, v in enumerate(order)}
            view = tuple(sorted((v, tuple(sorted(number[w] for w in near[v] if w in number))) for v in near if v not in number))
            merged.setdefault((frozenset(order), view), (order, seq))
        states = list(merged.values())
    order, seq = min(states)
    return ".".join(f"{i}-{j}" for i, step in enumerate(seq, 1) for j in step), order


@dataclass(frozen=True)
class Shape:
    """A connected structure over positions 0..n-1 in canonical visiting order."""

    code: str

    @property
    def edges(self) -> tuple[Edge, ...]:
        pairs = [tuple(map(int, e.split("-"))) for e in self.code.split(".")]
        return tuple(sorted((min(e), max(e)) for e in pairs))

    @property
    def n_nodes(self) -> int:
        return max(map(max, self.edges)) + 1

    @property
    def n_edges(self) -> int:
        return len(self.edges)

    @property
    def n_aut(self) -> int:
        return len(automorphisms(self))

    @staticmethod
    def of(edges: Iterable[Edge]) -> Shape:
        return Shape(code(edges)[0])


def isomorphisms(small: Iterable[Edge], large: Iterable[Edge]) -> list[dict[int, int]]:
    """All bijections of nodes that carry one edge set onto the other (same sizes)."""
    a, b = _neighbours(small), _neighbours(large)
    if len(a) != len(b) or sum(map(len, a.values())) != sum(map(len, b.values())):
        return []
    order = code(small)[1]
    out: list[dict[int, int]] = []

    def place(i: int, done: dict[int, int]) -> None:
        if i == len(order):
            out.append(dict(done))
            return
        u = order[i]
        for w in b:
            if w not in done.values() and len(b[w]) == len(a[u]) and all((x in a[u]) == (y in b[w]) for x, y in done.items()):
                done[u] = w
                place(i + 1, done)
                del done[u]

    place(0, {})
    return out


@lru_cache(maxsize=None)
def automorphisms(shape: Shape) -> tuple[tuple[int, ...], ...]:
    """Permutations p of positions (position i is read as p[i]), the identity first."""
    found = {tuple(m[i] for i in range(shape.n_nodes)) for m in isomorphisms(shape.edges, shape.edges)}
    return tuple(sorted(found))


@lru_cache(maxsize=None)
def shapes(max_edges: int) -> tuple[Shape, ...]:
    """All connected shapes of 1..max_edges edges, by number of edges, then code."""
    return tuple(s for m in range(1, max_edges + 1) for s in shapes_of(m))


@lru_cache(maxsize=None)
def shapes_of(n_edges: int) -> tuple[Shape, ...]:
    if n_edges == 1:
        return (Shape.of([(0, 1)]),)
    found = set()
    for s in shapes_of(n_edges - 1):
        n, have = s.n_nodes, set(s.edges)
        grown = [(i, n) for i in range(n)] + [e for e in combinations(range(n), 2) if e not in have]
        found |= {Shape.of([*s.edges, e]) for e in grown}
    return tuple(sorted(found, key=lambda s: s.code))


# The named shapes of up to three edges.
EDGE = Shape.of([(0, 1)])
PATH2 = Shape.of([(0, 1), (0, 2)])
TRIANGLE = Shape.of([(0, 1), (1, 2), (0, 2)])
STAR3 = Shape.of([(0, 1), (0, 2), (0, 3)])
PATH3 = Shape.of([(0, 1), (1, 2), (2, 3)])
NAMES = {EDGE: "edge", PATH2: "path2", TRIANGLE: "triangle", STAR3: "star3", PATH3: "path3"}
