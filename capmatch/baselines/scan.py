"""Scan baseline: an inverted list of id tuples for each shape; labels are fetched and compared for every fragment."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graphs import CapacityGraph
from ..operators import mine
from ..operators.cells import xs
from ..plans.canon import Shape
from ..plans.model import Need, satisfied


def probe(frags: DataFrame, shape: Shape, g: CapacityGraph, needs: Sequence[Need | None]) -> DataFrame:
    rows = mine.with_labels(frags, shape, g)
    for x, need in zip(xs(len(needs)), needs, strict=True):
        if need is not None:
            rows = rows.where(satisfied(F.col(x), need))
    return rows.select(*mine.positions(shape))
