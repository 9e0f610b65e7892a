"""Joining candidate sets on the request nodes they share."""

from __future__ import annotations

from collections.abc import Mapping, Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.decompose import RequestFragment


def shared_and_apart(left: Sequence[str], right: Sequence[str]) -> tuple[list[str], list[tuple[str, str]]]:
    """The key (nodes both sides have) and the pairs of other nodes, which must differ."""
    shared = [c for c in left if c in right]
    return shared, [(a, b) for a in left if a not in shared for b in right if b not in shared]


def key_positions(left: Sequence[str], right: Sequence[str]) -> tuple[list[int], list[int]]:
    """Where the key's nodes stand in either id tuple, counted from 1."""
    shared, _ = shared_and_apart(left, right)
    return [list(left).index(c) + 1 for c in shared], [list(right).index(c) + 1 for c in shared]


def _differ(apart: Sequence[tuple[str, str]], prefix: str = "") -> Column:
    out = F.lit(True)
    for a, b in apart:
        out = out & (F.col(a) != F.col(prefix + b))
    return out


def join(left: DataFrame, right: DataFrame, method: str = "keyed", hint: str | None = None) -> DataFrame:
    """Mappings that agree on shared nodes and map all others to different ids.

    ``keyed``: an equi-join on the shared nodes; ``plain``: every pair is compared (a
    baseline). ``hint``: broadcast, shuffle_hash or merge.
    """
    shared, apart = shared_and_apart(left.columns, right.columns)
    if method == "plain":
        other = right.select(*[F.col(c).alias(f"r_{c}") for c in right.columns])
        same = F.lit(True)
        for c in shared:
            same = same & (F.col(c) == F.col(f"r_{c}"))
        rows = left.crossJoin(other).where(same & _differ(apart, "r_"))
        return rows.select(*left.columns, *[F.col(f"r_{c}").alias(c) for c in right.columns if c not in shared])
    if not shared:
        raise ValueError("fragments that share no node cannot be joined by key")
    return left.join(right.hint(hint) if hint else right, shared).where(_differ(apart)).select(*left.columns, *[c for c in right.columns if c not in shared])


def reduced(order: Sequence[RequestFragment], sets: Mapping[RequestFragment, DataFrame]) -> dict[RequestFragment, DataFrame]:
    """Semi-join reduction along the order and back: only candidates that can take part stay."""
    out = dict(sets)
    steps = [(order[i], order[j]) for i in range(1, len(order)) for j in range(i) if set(order[i].nodes) & set(order[j].nodes)]
    for a, b in [*steps, *[(b, a) for a, b in reversed(steps)]]:
        shared, _ = shared_and_apart(out[a].columns, out[b].columns)
        out[a] = out[a].join(out[b].select(*shared), shared, "left_semi")
    return out


def execute(order: Sequence[RequestFragment], sets: Mapping[RequestFragment, DataFrame], method: str = "keyed", reduce: bool = False) -> DataFrame:
    """Left-deep joins in the given order."""
    if reduce:
        sets = reduced(order, sets)
    rows = sets[order[0]]
    for f in order[1:]:
        rows = join(rows, sets[f], method)
    return rows
