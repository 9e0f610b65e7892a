"""Connected components by repeated contraction."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.storage import durable


def components(edges: DataFrame, a: str = "src", b: str = "dst") -> DataFrame:
    """(node, root): root is the smallest id of the node's component. A request larger than a component cannot match.

    Each round moves every node to the smallest of itself and its neighbours and
    renames the edges; a component shrinks to its smallest node.
    """
    edges = durable(edges.select(F.col(a).alias("a"), F.col(b).alias("b")).where("a <> b").distinct(), "edges")
    label = None
    while True:
        both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        step = durable(both.groupBy(F.col("a").alias("node")).agg(F.min("b").alias("low")).select("node", F.least("node", "low").alias("root")), "step")
        if label is None:
            label = step
        else:
            moved = step.select(F.col("node").alias("root"), F.col("root").alias("next"))
            label = durable(label.join(moved, "root", "left").select("node", F.coalesce("next", "root").alias("root")), "labels")
        ends = {side: step.select(F.col("node").alias(side), F.col("root").alias(f"{side}_root")) for side in ("a", "b")}
        edges = edges.join(ends["a"], "a").join(ends["b"], "b").select(F.col("a_root").alias("a"), F.col("b_root").alias("b"))
        edges = durable(edges.where("a <> b").distinct(), "edges")
        if edges.isEmpty():
            return label
