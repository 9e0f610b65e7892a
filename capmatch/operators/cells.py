"""The cell index: equi-depth grid over the label tuples of one shape."""

from __future__ import annotations

import json
from collections.abc import Mapping, Sequence
from dataclasses import dataclass
from functools import cached_property

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions import cell_id, digit
from ..graphs import CapacityGraph
from ..plans.canon import Shape
from ..sources.storage import scratch_path
from . import mine

#: Buckets in which exact cut points are looked for, between the least and the largest label of a dimension.
BUCKETS = 4096
#: Relative rank error of KLL cuts is about this many parts of one.
KLL_K = 2000


def xs(d: int) -> list[str]:
    return [f"x{i + 1}" for i in range(d)]


def bs(d: int) -> list[str]:
    return [f"b{i + 1}" for i in range(d)]


def melted(frags: DataFrame, d: int) -> DataFrame:
    """(dim, x) for each fragment and dimension, nulls left out."""
    rows = F.array(*[F.struct(F.lit(i + 1).alias("dim"), F.col(c).alias("x")) for i, c in enumerate(xs(d))])
    return frags.select(F.inline(rows)).where("x is not null")


def cuts(frags: DataFrame, d: int, density: int | Mapping[int, int], method: str = "exact") -> DataFrame:
    """(dim, j, cut): the label at rank ceil(j n / density), j = 1 .. density - 1.

    Exact cuts need no global sort: values are counted, counts are summed by bucket,
    each rank picks its bucket and only the values of picked buckets are ranked.
    ``approx`` and ``kll`` take one pass with a mergeable quantile sketch; ``uniform``
    looks at nothing.
    """
    spark = frags.sparkSession
    per = {i: density if isinstance(density, int) else density[i] for i in range(1, d + 1)}
    wanted = spark.createDataFrame([(i, j, n) for i, n in per.items() for j in range(1, n)], "dim int, j int, parts int")
    if method == "uniform":
        return wanted.select("dim", "j", (F.col("j") / F.col("parts")).alias("cut"))
    values = melted(frags, d)
    if method == "approx":
        most = sorted({n for n in per.values() if n > 1})
        found = values.groupBy("dim").agg(*[F.percentile_approx("x", [j / n for j in range(1, n)], 10_000).alias(f"p{n}") for n in most])
        out = None
        for n in most:
            dims = [i for i, k in per.items() if k == n]
            part = found.where(F.col("dim").isin(dims)).select("dim", F.posexplode(f"p{n}").alias("j", "cut")).withColumn("j", F.col("j") + 1)
            out = part if out is None else out.unionByName(part)
        return out if out is not None else wanted.select("dim", "j", F.lit(0.0).alias("cut")).limit(0)
    if method == "kll":
        sketch, out = values.groupBy("dim").agg(F.kll_sketch_agg_double("x", KLL_K).alias("sketch")), wanted.select("dim", "j", F.lit(0.0).alias("cut")).limit(0)
        for n in sorted({n for n in per.values() if n > 1}):
            ranks = F.array(*[F.lit(j / n) for j in range(1, n)])
            mine_ = sketch.where(F.col("dim").isin([i for i, k in per.items() if k == n]))
            part = mine_.select("dim", F.posexplode(F.kll_sketch_get_quantile_double("sketch", ranks)).alias("j", "cut")).withColumn("j", F.col("j") + 1)
            out = out.unionByName(part)
        return out
    return ranked(values.groupBy("dim", "x").agg(F.count("*").alias("n")), wanted).select("dim", "j", "cut")


def ranked(counts: DataFrame, wanted: DataFrame) -> DataFrame:
    """(dim, parts, j, cut): exact cuts out of counted values (dim, x, n), for rows (dim, j, parts)."""
    ends = counts.groupBy("dim").agg(F.min("x").alias("least"), F.max("x").alias("most"))
    place = F.floor((F.col("x") - F.col("least")) / (F.col("most") - F.col("least")) * BUCKETS)
    bucket = F.when(F.col("most") > F.col("least"), F.least(place, F.lit(BUCKETS - 1))).otherwise(0).cast("int")
    counts = counts.join(F.broadcast(ends), "dim").withColumn("bucket", bucket).drop("least", "most")
    by = W.partitionBy("dim").orderBy("bucket")
    sums = counts.groupBy("dim", "bucket").agg(F.sum("n").alias("n"))
    sums = sums.select("dim", "bucket", F.sum("n").over(by).alias("upto"), F.sum("n").over(W.partitionBy("dim")).alias("all"), "n")
    ranks = wanted.join(sums, "dim").withColumn("rank", F.ceil(F.col("j") * F.col("all") / F.col("parts")))
    ranks = ranks.where("rank > upto - n and rank <= upto").select("dim", "bucket", "parts", "j", (F.col("rank") - F.col("upto") + F.col("n")).alias("rank"))
    picked = F.broadcast(ranks.select("dim", "bucket").distinct())
    inside = counts.join(picked, ["dim", "bucket"], "left_semi").withColumn("upto", F.sum("n").over(W.partitionBy("dim", "bucket").orderBy("x")))
    inside = inside.select("dim", "bucket", "x", F.col("upto") - F.col("n") + 1, "upto").toDF("dim", "bucket", "x", "first", "upto")
    return inside.join(F.broadcast(ranks), ["dim", "bucket"]).where("rank between first and upto").select("dim", "parts", "j", F.col("x").alias("cut"))


@dataclass(frozen=True)
class CellIndex:
    """``table``: n1..nk, x1..xd, b1..bd, cell; one row for each occurrence of the shape.

    ``cells`` is the stored directory where there is one. An index under ``delta`` updates
    also has its ``base`` and the ``delta`` rows that replace some of it.
    """

    shape: Shape
    table: DataFrame
    cuts: tuple[tuple[float, ...], ...]
    dims: tuple[tuple, ...]
    cells: DataFrame | None = None
    base: DataFrame | None = None
    delta: DataFrame | None = None

    @property
    def d(self) -> int:
        return len(self.dims)

    @property
    def density(self) -> tuple[int, ...]:
        return tuple(len(c) + 1 for c in self.cuts)

    @property
    def ids(self) -> list[str]:
        return mine.positions(self.shape)

    def directory(self) -> DataFrame:
        """(b1..bd, cell, n) of the cells that have fragments: the stored one, else counted from the rows."""
        return self.cells if self.cells is not None else self.table.groupBy(*bs(self.d), "cell").agg(F.count("*").alias("n"))

    @cached_property
    def n_cells(self) -> int:
        return self.directory().count()

    def celled(self, rows: DataFrame) -> DataFrame:
        """Adds digits and cell to rows that have x1..xd."""
        return with_cells(rows, self.cuts)

    def labels(self) -> tuple[set[str], set[str]]:
        """The node labels and edge labels that the index knows."""
        return {name for kind, _, name in self.dims if kind == "node"}, {name for kind, _, name in self.dims if kind == "edge"}

    def save(self, path: str) -> None:
        """Files clustered by the digits, a directory for each first digit; the cell directory; a manifest.

        Ids are the last range keys, so that a cell in which most fragments tie is still spread over files."""
        keys = [F.col(c) for c in (*bs(self.d), *self.ids)]
        keyed = self.table.repartitionByRange(*keys).sortWithinPartitions(*bs(self.d))
        keyed.write.mode("overwrite").partitionBy("b1").parquet(f"{path}/cells")
        spark = self.table.sparkSession
        written = spark.read.schema(self.table.schema).parquet(f"{path}/cells")
        written.groupBy(*bs(self.d), "cell").agg(F.count("*").alias("n")).coalesce(1).write.mode("overwrite").parquet(f"{path}/directory")
        manifest = json.dumps({"code": self.shape.code, "cuts": self.cuts, "dims": self.dims, "types": self.table.schema.json()})
        spark.createDataFrame([(manifest,)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/manifest")

    @staticmethod
    def load(spark: SparkSession, path: str) -> CellIndex:
        m = json.loads(spark.read.text(f"{path}/manifest").first()[0])
        dims = tuple((kind, tuple(at) if isinstance(at, list) else at, label) for kind, at, label in m["dims"])
        schema = T.StructType.fromJson(json.loads(m["types"]))
        table = spark.read.schema(schema).parquet(f"{path}/cells").select(*schema.names)
        counted = ", ".join(f"{b} smallint" for b in bs(len(dims))) + ", cell bigint, n bigint"
        return CellIndex(Shape(m["code"]), table, tuple(map(tuple, m["cuts"])), dims, spark.read.schema(counted).parquet(f"{path}/directory"))

    def stored(self, label: str = "index") -> CellIndex:
        """The same index, written to the shared folder and read from there."""
        path = scratch_path(self.table.sparkSession, label)
        self.save(path)
        return CellIndex.load(self.table.sparkSession, path)


def with_cells(rows: DataFrame, cut: Sequence[Sequence[float]]) -> DataFrame:
    d = len(cut)
    rows = rows.withColumns({b: digit(F.col(x), c) for b, x, c in zip(bs(d), xs(d), cut, strict=True)})
    return rows.withColumn("cell", cell_id([F.col(b) for b in bs(d)], [len(c) + 1 for c in cut]))


def cut_lists(cut: DataFrame, d: int) -> tuple[tuple[float, ...], ...]:
    """Cut points by dimension; (density - 1) d numbers reach the driver."""
    rows = cut.collect()
    return tuple(tuple(sorted(r["cut"] for r in rows if r["dim"] == i)) for i in range(1, d + 1))


def build(g: CapacityGraph, shape: Shape, density: int | Mapping[int, int] = 5, method: str = "exact", frags: DataFrame | None = None) -> CellIndex:
    """Mine (unless given), label, cut, assign. Only cells that have fragments exist: the cost is d n, not density^d."""
    dims = tuple(mine.dimensions(shape, g))
    labelled = mine.with_labels(mine.fragments(g, shape) if frags is None else frags, shape, g)
    lists = cut_lists(cuts(labelled, len(dims), density, method), len(dims))
    return CellIndex(shape, with_cells(labelled, lists), lists, dims)
