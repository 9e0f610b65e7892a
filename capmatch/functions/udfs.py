"""User functions where built-in expressions have no form: canonical codes, and cut points of small groups."""

from __future__ import annotations

import math

import pandas as pd
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

from ..plans.canon import code
from ..shipping import ship


def canon_code(spark: SparkSession):
    """A pandas UDF: array of (i, j) structs, the edges of a small connected graph, to its canonical code; null for null,
    empty or unconnected graphs."""
    ship(spark)

    def one(edges) -> str | None:
        pairs = [] if edges is None else [(int(e["i"]), int(e["j"])) for e in edges]
        if not pairs:
            return None
        seen, grown = {pairs[0][0]}, True
        while grown:
            more = {v for e in pairs if seen & set(e) for v in e} - seen
            seen, grown = seen | more, bool(more)
        return code({(min(e), max(e)) for e in pairs if e[0] != e[1]})[0] if seen == {v for e in pairs for v in e} else None

    @F.pandas_udf("string")
    def canon(edges: pd.Series) -> pd.Series:
        return edges.map(one)

    return canon


def equi_depth_cuts(density: int):
    """A grouped aggregate: the labels at ranks ceil(j n / density) of each group. A group is held by one task, so this is
    for groups of a bounded size; ``cells.cuts`` has no such bound."""

    @F.pandas_udf("array<double>")
    def cuts(x: pd.Series) -> list[float]:
        ranked = sorted(x.dropna())
        return [float(ranked[math.ceil(j * len(ranked) / density) - 1]) for j in range(1, density)] if ranked else []

    return cuts


def code_of_edges(spark: SparkSession, edges: Column) -> Column:
    return canon_code(spark)(edges)
