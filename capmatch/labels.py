"""Label columns: normalising, thresholds, traces over time, distributions."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .graphs import CapacityGraph
from .shipping import ship


def normalise(df: DataFrame, col: str, low: float, high: float, into: str = "label", decimal: bool = False) -> DataFrame:
    """Label in 0..1 by fixed domain bounds; optionally as decimal(18,6), where exact ties matter."""
    x = (F.col(col) - low) / (high - low)
    return df.withColumn(into, x.cast("decimal(18,6)") if decimal else x)


def at_least(df: DataFrame, col: str, value: float) -> DataFrame:
    return df.where(F.col(col) >= value)


def fill(df: DataFrame, col: str, value: float) -> DataFrame:
    return df.withColumn(col, F.coalesce(F.col(col), F.lit(value)))


def attach(nodes: DataFrame, values: DataFrame, into: str) -> DataFrame:
    """Left join of (id, value): nodes without one keep null."""
    return nodes.join(values.select("id", F.col("value").alias(into)), "id", "left")


def pick_nodes(nodes: DataFrame, percent: int, seed: int = 7) -> DataFrame:
    """About ``percent`` of the nodes by a modular rule that SQL can repeat."""
    return nodes.where((F.col("id") * 7919 + seed) % 100 < percent)


def changes(trace: DataFrame) -> DataFrame:
    """Each update with the value it replaces and the one that follows."""
    w = W.partitionBy("id").orderBy("ts", "seq")
    return trace.select("id", "seq", "value", F.lag("value").over(w).alias("old"), F.lead("value").over(w).alias("next"))


def rolling(trace: DataFrame, rows: int | None = None, seconds: int | None = None) -> DataFrame:
    """Mean of the last rows, or of the last seconds, up to each update."""
    w = W.partitionBy("id")
    if rows is not None:
        w = w.orderBy("ts", "seq").rowsBetween(-(rows - 1), 0)
    else:
        w = w.orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(-seconds * 10**6, 0)
    return trace.select("id", "seq", F.avg("value").over(w).alias("mean"), F.count("*").over(w).alias("n"))


def as_of(requests: DataFrame, trace: DataFrame) -> DataFrame:
    """(req_id, id, value): the label valid when each request arrived; null before the first update.

    One union, one window: requests and updates of an id are sorted together and the
    last update is carried forward, so no pair of rows is ever built.
    """
    u = trace.select("id", "ts", F.lit(0).alias("kind"), "seq", F.lit(None).cast("long").alias("req_id"), F.col("value"))
    q = requests.select("id", "ts", F.lit(1).alias("kind"), F.lit(None).cast("long").alias("seq"), "req_id", F.lit(None).cast("double").alias("value"))
    w = W.partitionBy("id").orderBy("ts", "kind", "seq").rowsBetween(W.unboundedPreceding, 0)
    return u.unionByName(q).withColumn("value", F.last("value", True).over(w)).where("kind = 1").select("req_id", "id", "value")


def within(requests: DataFrame, trace: DataFrame, seconds: int) -> DataFrame:
    """(req_id, id, n, total): updates in the ``seconds`` up to each request, by an equi-join on id and time bucket."""
    micros = lambda c: F.unix_micros(F.col(c).cast("timestamp"))
    width = seconds * 10**6
    u = trace.select("id", micros("ts").alias("ut"), "value").withColumn("bucket", F.floor(F.col("ut") / width))
    q = requests.select("req_id", "id", micros("ts").alias("qt"))
    q = q.withColumn("bucket", F.explode(F.array(F.floor(F.col("qt") / width), F.floor(F.col("qt") / width) - 1)))
    hits = q.join(u, ["id", "bucket"]).where((F.col("ut") <= F.col("qt")) & (F.col("ut") > F.col("qt") - width))
    return hits.groupBy("req_id", "id").agg(F.count("*").alias("n"), F.sum("value").alias("total"))


def beta_fit(df: DataFrame, x: Column) -> DataFrame:
    """Beta parameters by moments: one row (mean, variance, a, b)."""
    m = df.agg(F.avg(x).alias("mean"), F.var_samp(x).alias("variance"))
    k = F.col("mean") * (1 - F.col("mean")) / F.col("variance") - 1
    return m.select("mean", "variance", (F.col("mean") * k).alias("a"), ((1 - F.col("mean")) * k).alias("b"))


def beta_sample(g: CapacityGraph, a: float, b: float, seed: int, into: str = "cpu") -> CapacityGraph:
    """The same topology with beta-distributed labels; a node's draw depends on its id and the seed only."""
    ship(g.nodes.sparkSession)

    @F.pandas_udf("double")
    def draw(ids: pd.Series) -> pd.Series:
        return pd.Series([np.random.default_rng([seed, int(i) & (2**63 - 1)]).beta(a, b) for i in ids])

    return CapacityGraph(g.nodes.select("id", draw("id").alias(into)), g.edges, (into,), g.edge_labels)


def top(nodes: DataFrame, k: int, by: str, group: str | None = None) -> DataFrame:
    """The k nodes with most capacity, overall or in each group."""
    if group is None:
        return nodes.orderBy(F.desc(by), "id").limit(k)
    w = W.partitionBy(group).orderBy(F.desc(by), "id")
    return nodes.withColumn("place", F.row_number().over(w)).where(F.col("place") <= k)
