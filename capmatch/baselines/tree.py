"""Tree baselines: bounding boxes over label tuples, packed by sort-tile or split at medians, and the median tree's updates."""

from __future__ import annotations

import math
from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions import digit
from ..operators.cells import CellIndex, cut_lists, cuts, xs
from ..plans.model import Need, satisfied
from ..sources.storage import durable

#: Levels of a median tree between two written tables: its plan would else grow with every level.
LEVELS = 4


def build_rect(index: CellIndex, leaf: int = 64) -> DataFrame:
    """Sort-tile packing: slabs of equal depth along the first dimension, equal runs along the second within a slab."""
    n = index.table.count()
    slabs = max(1, round(math.sqrt(n / leaf)))
    first = cut_lists(cuts(index.table, 1, slabs), 1)[0]
    rows = index.table.withColumn("slab", digit(F.col("x1"), first).cast("int"))
    second = "x2" if index.d > 1 else "x1"
    w = W.partitionBy("slab").orderBy(second, *index.ids)
    rows = rows.withColumn("run", F.floor((F.row_number().over(w) - 1) / leaf).cast("int"))
    return rows.withColumn("leaf", F.concat_ws("/", "slab", "run")).drop("slab", "run")


@dataclass(frozen=True)
class MedianTree:
    """``rows``: id tuples with labels and ``leaf``; ``splits``: for each level (leaf, median) as tables."""

    rows: DataFrame
    splits: tuple[DataFrame, ...]
    ids: tuple[str, ...]
    d: int

    def placed(self, rows: DataFrame) -> DataFrame:
        """Rows with x1..xd sent down the splits to their leaves."""
        rows = rows.withColumn("leaf", F.lit(1).cast("long"))
        for level, medians in enumerate(self.splits):
            x = xs(self.d)[level % self.d]
            rows = rows.join(medians, "leaf", "left").withColumn("leaf", 2 * F.col("leaf") + F.coalesce((F.col(x) >= F.col("m")).cast("long"), F.lit(0))).drop("m")
        return rows.withColumn("leaf", F.col("leaf").cast("string"))

    def updated(self, fresh: DataFrame) -> MedianTree:
        """After a batch (rows of ``update.recelled``): every touched fragment is deleted from its leaf and inserted where
        its new labels lead, whether it moves far or not."""
        new = self.placed(fresh.select(*self.ids, *xs(self.d)))
        kept = self.rows.join(fresh.select(*self.ids), list(self.ids), "left_anti")
        rows = durable(kept.select(*new.columns).unionByName(new), "tree")
        return MedianTree(rows, self.splits, self.ids, self.d)


def median_tree(index: CellIndex, leaf: int = 64) -> MedianTree:
    """Median splits, dimensions in turn, until leaves are small."""
    rows = index.table.select(*index.ids, *xs(index.d)).withColumn("leaf", F.lit(1).cast("long"))
    depth, splits = max(0, math.ceil(math.log2(max(1, index.table.count() / leaf)))), []
    for level in range(depth):
        x = xs(index.d)[level % index.d]
        medians = durable(rows.groupBy("leaf").agg(F.percentile_approx(x, 0.5, 10_000).alias("m")), "medians")
        splits.append(medians)
        rows = rows.join(medians, "leaf").withColumn("leaf", 2 * F.col("leaf") + F.coalesce((F.col(x) >= F.col("m")).cast("long"), F.lit(0))).drop("m")
        if level % LEVELS == LEVELS - 1:
            rows = durable(rows, "tree")
    return MedianTree(durable(rows.withColumn("leaf", F.col("leaf").cast("string")), "tree"), tuple(splits), tuple(index.ids), index.d)


def build_kd(index: CellIndex, leaf: int = 64) -> DataFrame:
    return median_tree(index, leaf).rows


def boxes(tree: DataFrame, d: int) -> DataFrame:
    """(leaf, n, lo1..lod, hi1..hid)."""
    ends = [f(F.col(x)).alias(f"{name}{i + 1}") for i, x in enumerate(xs(d)) for f, name in ((F.min, "lo"), (F.max, "hi"))]
    return tree.groupBy("leaf").agg(F.count("*").alias("n"), *ends)


def probe(tree: DataFrame, index: CellIndex, needs: Sequence[Need | None], box: DataFrame | None = None) -> DataFrame:
    """Leaves whose box can hold an answer, then every label of theirs. ``box``: stored boxes, else made anew. Operators
    that aren't monotone prune by either end."""
    box = boxes(tree, index.d) if box is None else box
    for i, need in enumerate(needs, 1):
        if need is not None:
            op, v = need
            low, high = F.col(f"lo{i}"), F.col(f"hi{i}")
            open_ = {"le": high >= v, "lt": high > v, "ge": low <= v, "gt": low < v, "eq": (low <= v) & (high >= v), "ne": (low != v) | (high != v)}[op]
            box = box.where(open_)
    rows = tree.join(box.select("leaf"), "leaf", "left_semi")
    for x, need in zip(xs(index.d), needs, strict=True):
        if need is not None:
            rows = rows.where(satisfied(F.col(x), need))
    return rows.select(*index.ids)


def update_cost(changes: DataFrame) -> DataFrame:
    """Operations of a tree for the same batch: a delete and an insert for every touched fragment."""
    return changes.agg((2 * F.count("*")).alias("ops"))
