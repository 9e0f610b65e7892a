"""Request decomposition: every connected part of a request that has an indexed shape."""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass

from .canon import Shape, automorphisms, code
from .model import RequestGraph


@dataclass(frozen=True)
class RequestFragment:
    """Request edges of one shape; ``nodes[i]`` is the request node at position i of the shape."""

    shape: Shape
    nodes: tuple[str, ...]
    edges: frozenset[tuple[str, str]]

    @property
    def name(self) -> str:
        return "_".join(sorted("".join(e) for e in self.edges))

    @property
    def elements(self) -> frozenset:
        return self.edges | frozenset(self.nodes)

    def orientations(self) -> list[tuple[str, ...]]:
        """All readings: the request node at each position, one for each automorphism of the shape."""
        return [tuple(self.nodes[p[i]] for i in range(len(self.nodes))) for p in automorphisms(self.shape)]


def request_fragments(request: RequestGraph, shapes: Iterable[Shape]) -> list[RequestFragment]:
    """Fragments of ``request`` with an indexed shape, smaller ones first."""
    known = {s.code: s for s in shapes}
    most = max((s.n_edges for s in known.values()), default=0)
    number = {v: i for i, v in enumerate(request.nodes)}
    parts = {frozenset([e]) for e in request.edges}
    found: dict[frozenset, RequestFragment] = {}
    for _ in range(most):
        grown = set()
        for part in parts:
            text, order = code([(number[u], number[v]) for u, v in part])
            if text in known:
                found[part] = RequestFragment(known[text], tuple(request.nodes[i] for i in order), part)
            ends = {w for e in part for w in e}
            grown |= {part | {e} for e in request.edges if e not in part and ends & set(e)}
        parts = grown
    return sorted(found.values(), key=lambda f: (len(f.edges), f.name))


def oriented_count(fragments: Iterable[RequestFragment]) -> int:
    """How many ordered readings the fragments have together."""
    return sum(f.shape.n_aut for f in fragments)
