"""Mixing sources to target weights along a time-varying curriculum.

Every source has a weight schedule over training time. Its integral, scaled to the
source's target, is the source's cumulative demand in words; inverting it gives the
moment at which the k-th word of the source is consumed. Documents lie on their
source's stream in a fixed pseudo-random order, repeated when the target exceeds the
source, and are range-sorted by the moment they start.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import BLANKS, durable, hidden

#: Slices of a source's stream; a slice holds 1/8192 of a source, however large it is.
SLICES = 8192


def size_in_words(text: Column) -> Column:
    """Words of ``[^\\x20\\x09-\\x0D]+``, counted without building them: one mark for each."""
    text = F.ltrim(F.coalesce(text, F.lit("")), F.lit(BLANKS))
    return F.char_length(F.regexp_replace(text, f"[^{BLANKS}]++[{BLANKS}]*+", "x")).cast("long")


def ranked_sources(sizes: DataFrame) -> DataFrame:
    """Adds ``rank``, the place by code point from 0, null last: sources are dealt by range, numbered in each
    range, and only the ranges' counts reach the driver."""
    placed = sizes.repartitionByRange(F.col("source").isNull(), F.col("source")).withColumn("range", F.spark_partition_id())
    placed = durable(placed, "sources")
    before, rows = 0, []
    for r in placed.groupBy("range").count().orderBy("range").collect():
        rows.append((r["range"], before))
        before += r["count"]
    starts = placed.sparkSession.createDataFrame(rows, "range int, before long")
    inside = F.row_number().over(W.partitionBy("range").orderBy(F.col("source").isNull(), "source"))
    return placed.join(F.broadcast(starts), "range").withColumn("rank", F.col("before") + inside - 1).drop("range", "before")


def source_targets(sizes: DataFrame, weights: Sequence[float], share: float, most: float) -> DataFrame:
    """(source, source_size, rank, target) from ``(source, source_size)``.

    ``share`` times all sizes is split by weight; what exceeds ``most`` times a
    source's size goes to the others by weight until none is above. That fixed point
    is a water level: each round fills the sources that lie below it and raises it by
    what they leave, two sums over the sources a round.
    """
    weight = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (F.col("rank") % len(weights) + 1).cast("int"))
    rows = durable(ranked_sources(sizes).withColumn("weight", weight).withColumn("limit", F.col("source_size") * F.lit(float(most))), "targets")
    whole, every = rows.agg(F.coalesce(F.sum("source_size"), F.lit(0)), F.coalesce(F.sum("weight"), F.lit(0.0))).first()
    filled, light, level = 0.0, 0.0, 0.0
    while every > light:
        level = (share * whole - filled) / (every - light)
        below = rows.where(F.col("limit") <= F.lit(level) * F.col("weight"))
        now = below.agg(F.coalesce(F.sum("limit"), F.lit(0.0)), F.coalesce(F.sum("weight"), F.lit(0.0))).first()
        if now[1] <= light:
            break
        filled, light = now
    target = F.least("limit", F.lit(level) * F.col("weight")) if every > light else F.col("limit")
    return rows.select("source", "source_size", "rank", target.alias("target"))


def mix(
    docs: DataFrame,
    text: str = "text",
    doc_id: str = "doc_id",
    source: str = "source",
    weights: Sequence[float] = (3, 1, 2),
    share: float = 1.5,
    most: float = 2.0,
    ramp: Sequence[float] = (0.5, 0.0, -0.5),
    seed: int = 11,
) -> DataFrame:
    """``docs``, one row for each of its rows, with words taken and position(s) in training, sorted by position.

    The weight of a source at time t in [0, 1] is proportional to ``1 + r (2t - 1)``
    with ``r`` from ``ramp`` (repeating like the weights; -1 < r < 1): negative ramps
    come early, positive ones late. ``position`` is when the first copy starts,
    ``positions`` lists all copies taken, ``taken`` the words over all copies; the copy
    that crosses the target is taken in part, so each source meets its target.

    Null texts have size 0 and take nothing; null sources form one source, last in
    order. Rows stand for themselves: null and repeated ids are kept, each row once, with
    null ids placed by their text and equal ids ordered by it; equal rows are interchangeable.
    An input column named like an output gives way to it.
    The window runs within one of SLICES slices of a source, never over a source.
    """
    if any(not -1 < r < 1 for r in ramp):
        raise ValueError("ramp must lie strictly between -1 and 1")
    p = hidden(docs, "cm_")
    given = {c: f"{p}given_{k}" for k, c in enumerate(docs.columns)}
    rows = docs.select(*[F.col(f"`{c}`").alias(v) for c, v in given.items()])
    ident, body = F.col(given[doc_id]), F.col(given[text])
    rows = rows.select("*", F.col(given[source]).alias("source"), size_in_words(body).alias("size"), F.xxhash64(F.lit(seed), body).alias(f"{p}body"))
    rows = rows.withColumn(f"{p}key", F.when(ident.isNull(), F.col(f"{p}body")).otherwise(F.xxhash64(F.lit(seed), ident)))
    rows = rows.withColumn(f"{p}slice", F.pmod(F.col(f"{p}key"), F.lit(SLICES)).cast("int"))
    sliced = durable(rows.groupBy("source", f"{p}slice").agg(F.sum("size").alias(f"{p}words")), "slices")
    before = W.partitionBy("source").orderBy(f"{p}slice").rowsBetween(W.unboundedPreceding, -1)
    targets = source_targets(sliced.groupBy("source").agg(F.sum(f"{p}words").alias("source_size")), weights, share, most)
    sliced = sliced.withColumn(f"{p}offset", F.coalesce(F.sum(f"{p}words").over(before), F.lit(0)))
    tilt = F.element_at(F.array(*[F.lit(float(r)) for r in ramp]), (F.col("rank") % len(ramp) + 1).cast("int"))
    targets = targets.withColumn("ramp", tilt)
    t_, s_ = targets.alias("t"), sliced.alias("s")
    starts = s_.join(t_, F.col("s.source").eqNullSafe(F.col("t.source"))).select(
        F.col("s.source").alias(f"{p}source"), F.col(f"s.{p}slice").alias(f"{p}s"), f"s.{p}offset", "t.source_size", "t.target", "t.ramp"
    )
    within = W.partitionBy("source", f"{p}slice").orderBy(f"{p}key", ident, f"{p}body")
    rows = rows.withColumn(f"{p}in", F.sum("size").over(within.rowsBetween(W.unboundedPreceding, 0)) - F.col("size"))
    rows = rows.join(starts, F.col("source").eqNullSafe(F.col(f"{p}source")) & (F.col(f"{p}slice") == F.col(f"{p}s")))
    begin = F.col(f"{p}offset") + F.col(f"{p}in")
    size, whole, target = F.col("size"), F.col("source_size"), F.round("target").cast("long")
    copies = F.transform(F.sequence(F.lit(0), F.lit(max(0, int(-(-most // 1)) - 1))), lambda k: begin + k * whole)
    rows = rows.withColumn(f"{p}at", F.filter(copies, lambda x: (x < target) & (size > 0)))
    taken = F.aggregate(f"{p}at", F.lit(0).cast("long"), lambda a, x: a + F.least(size, target - x))
    r = F.col("ramp")

    def moment(x: Column) -> Column:
        u = x / F.greatest(target, F.lit(1))  # demand up to t is (1 - r) t + r t^2
        return F.when(r == 0, u).otherwise((r - 1 + F.sqrt((1 - r) * (1 - r) + 4 * r * u)) / (2 * r))

    rows = rows.withColumn("positions", F.transform(f"{p}at", moment)).withColumn("taken", taken)
    out = rows.withColumn("position", F.get("positions", F.lit(0)))
    made = ["size", "source_size", "target", "taken", "position", "positions"]
    keep = [F.col(v).alias(c) for c, v in given.items() if c.lower() not in {"source", *made} or c == source]
    if source.lower() != "source":
        keep.append(F.col("source"))
    return out.orderBy(F.col("position").asc_nulls_last(), ident).select(*keep, *made)
