"""State-space search without an index: level by level with joins, or depth first over a broadcast adjacency."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..graphs import CapacityGraph
from ..operators.match import finish, first_r
from ..plans.model import RequestGraph, satisfied
from ..shipping import ship

#: Most directed edges that are broadcast for the depth-first form (16 bytes each).
BROADCAST_EDGES = 4_000_000


def visiting_order(request: RequestGraph) -> list[str]:
    """Connected order, best-connected nodes first."""
    near = {v: {w for e in request.edges if v in e for w in e if w != v} for v in request.nodes}
    order: list[str] = []
    while len(order) < len(near):
        choice = [v for v in near if v not in order and (not order or near[v] & set(order))]
        order.append(min(choice, key=lambda v: (-len(near[v] & set(order)), -len(near[v]), v)))
    return order


def levelwise(g: CapacityGraph, request: RequestGraph, r: int | None = None, order: str = "ids") -> DataFrame:
    """Set at a time: partial mappings grow by one request node a join, with label and consistency checks. With r and
    ``order="any"`` the roots are taken in growing shares, like the driving set of ``match``."""
    if r is not None and order == "any" and request.edges:
        return first_r(lambda share: _grown(g, request, share), request, visiting_order(request)[0], r)
    return finish(_grown(g, request, F.lit(True)), request, r, order)


def _grown(g: CapacityGraph, request: RequestGraph, roots: Column) -> DataFrame:
    order, both = visiting_order(request), g.both_ways
    able = lambda v: g.nodes.where(request.predicate(v, {x: F.col(x) for x in g.node_labels})).select(F.col("id").alias(v))
    rows, done = able(order[0]).where(roots), [order[0]]
    for v in order[1:]:
        first, *closing = [u for u in done if tuple(sorted((u, v))) in request.edges]
        step = both.select(F.col("u").alias(first), F.col("v").alias(v), *g.edge_labels)
        for x in g.edge_labels:
            if need := request.edge_need(first, v, x):
                step = step.where(satisfied(F.col(x), need))
        rows = rows.join(step.drop(*g.edge_labels), first).join(able(v), v, "left_semi")
        for u in done:
            rows = rows.where(F.col(u) != F.col(v))
        for u in closing:
            link = both.select(F.col("u").alias(u), F.col("v").alias(v), *g.edge_labels)
            for x in g.edge_labels:
                if need := request.edge_need(u, v, x):
                    link = link.where(satisfied(F.col(x), need))
            rows = rows.join(link.select(u, v), [u, v], "left_semi")
        done.append(v)
    return rows


def dfs(g: CapacityGraph, request: RequestGraph, r: int | None = None) -> DataFrame:
    """One mapping at a time from each root candidate, stopping at r in every partition.

    The adjacency is broadcast after its size was checked; a larger graph is refused
    (use ``levelwise``). Node needs only.
    """
    spark = g.nodes.sparkSession
    ship(spark)
    if g.edges.count() * 2 > BROADCAST_EDGES:
        raise ValueError("the graph is too large to broadcast; use levelwise")
    order = visiting_order(request)
    edges = g.both_ways.select("u", "v").toPandas()
    edges = edges.sort_values(["u", "v"])
    near = {int(u): frozenset(map(int, x)) for u, x in edges.groupby("u")["v"]}
    ok = g.nodes.select("id", *[request.predicate(v, {x: F.col(x) for x in g.node_labels}).alias(v) for v in order]).toPandas()
    able = {v: frozenset(map(int, ok["id"][np.asarray(ok[v].fillna(False), dtype=bool)])) for v in order}
    shared = spark.sparkContext.broadcast((near, able))
    back = [[i for i, u in enumerate(order[:k]) if tuple(sorted((u, v))) in request.edges] for k, v in enumerate(order)]

    def search(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        near, able = shared.value
        left = r if r is not None else -1
        for batch in batches:
            out: list[tuple[int, ...]] = []
            for root in batch["id"]:
                stack = [(int(root),)]
                while stack and left != 0:
                    m = stack.pop()
                    if len(m) == len(order):
                        out.append(m)
                        left -= 1
                        continue
                    k = len(m)
                    choice = able[order[k]]
                    for i in back[k]:
                        choice = choice & near.get(m[i], frozenset())
                    stack += [(*m, w) for w in sorted(choice, reverse=True) if w not in m]
            yield pd.DataFrame(out, columns=order, dtype="int64")

    roots = g.nodes.where(request.predicate(order[0], {x: F.col(x) for x in g.node_labels})).select("id")
    rows = roots.repartition(8).mapInPandas(search, ", ".join(f"{v} bigint" for v in order))
    return finish(rows, request, r)
