"""Request graphs: a small graph whose nodes and edges require capacities."""

from __future__ import annotations

from collections.abc import Mapping
from dataclasses import dataclass, field

from pyspark.sql import Column
from pyspark.sql import functions as F

#: required OP available
OPS = ("lt", "le", "eq", "ne", "ge", "gt")
SQL_OPS = {"lt": ">", "le": ">=", "eq": "=", "ne": "<>", "ge": "<=", "gt": "<"}  # seen from the available side

Need = tuple[str, float]


def satisfied(available: Column, need: Need) -> Column:
    """required OP available, as a condition on the available column; a null capacity satisfies nothing."""
    op, value = need
    v = F.lit(float(value))
    return {"lt": available > v, "le": available >= v, "eq": available == v, "ne": available != v, "ge": available <= v, "gt": available < v}[op]


def pair(u: str, v: str) -> tuple[str, str]:
    return (u, v) if u < v else (v, u)


@dataclass(frozen=True)
class RequestGraph:
    """``needs[node][label]`` and ``edge_needs[edge][label]`` are (operator, value); a label without a need is free."""

    nodes: tuple[str, ...]
    edges: tuple[tuple[str, str], ...]
    needs: Mapping[str, Mapping[str, Need]] = field(default_factory=dict)
    edge_needs: Mapping[tuple[str, str], Mapping[str, Need]] = field(default_factory=dict)

    @staticmethod
    def of(needs: Mapping[str, object], edges: str | list[tuple[str, str]] = "", label: str = "cpu", edge_needs: Mapping[str, object] | None = None, edge_label: str = "bw") -> RequestGraph:
        """``needs``: value, (operator, value) or {label: either} by node; ``edges``: "ab bc" or pairs."""
        ends = [tuple(e) for e in (edges.split() if isinstance(edges, str) else edges)]
        named = lambda x, name: {k: _need(v) for k, v in (x.items() if isinstance(x, Mapping) else {name: x}.items())}
        request = RequestGraph(
            tuple(sorted(needs)),
            tuple(sorted({pair(*e) for e in ends})),
            {k: named(v, label) for k, v in needs.items()},
            {pair(*k): named(v, edge_label) for k, v in (edge_needs or {}).items()},
        )
        request.check()
        return request

    def check(self) -> None:
        if any(u == v for u, v in self.edges):
            raise ValueError("a request edge joins two different nodes")
        if unknown := {n for e in self.edges for n in e} - set(self.nodes):
            raise ValueError(f"edges name unknown nodes: {sorted(unknown)}")
        if len(self.nodes) > 1 and not self.connected():
            raise ValueError("a request must be connected; match its components separately")
        for needs in (*self.needs.values(), *self.edge_needs.values()):
            if bad := {op for op, _ in needs.values()} - set(OPS):
                raise ValueError(f"unknown operators: {sorted(bad)}")

    def connected(self) -> bool:
        seen, todo = {self.nodes[0]}, [self.nodes[0]]
        while todo:
            u = todo.pop()
            for e in self.edges:
                if u in e:
                    for w in e:
                        if w not in seen:
                            seen.add(w)
                            todo.append(w)
        return len(seen) == len(self.nodes)

    def need(self, node: str, label: str) -> Need | None:
        return self.needs.get(node, {}).get(label)

    def edge_need(self, u: str, v: str, label: str) -> Need | None:
        return self.edge_needs.get(pair(u, v), {}).get(label)

    def predicate(self, node: str, available: Mapping[str, Column]) -> Column:
        """Condition on a node's available labels."""
        out = F.lit(True)
        for label, need in self.needs.get(node, {}).items():
            out = out & satisfied(available[label], need)
        return out

    def structure(self) -> tuple[tuple[str, ...], tuple[tuple[str, str], ...]]:
        return self.nodes, self.edges


def _need(x) -> Need:
    return (x[0], float(x[1])) if isinstance(x, tuple) else ("le", float(x))
