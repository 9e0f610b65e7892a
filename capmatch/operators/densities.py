"""Several densities of one node label over the same fragments, which are counted and never written.

Cuts need only how often each node takes each position. A label's digit depends on the node and its position, so digits are
assigned to nodes, before they are joined, and one pass over the fragments serves all densities.
"""

from __future__ import annotations

from collections.abc import Mapping, Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import digit
from ..graphs import CapacityGraph
from ..plans.canon import Shape
from ..sources.storage import durable
from . import mine, search
from .cells import CellIndex, bs, ranked, with_cells

#: Cut points by density, then by dimension.
Lists = Mapping[int, tuple[tuple[float, ...], ...]]


def cut_lists(places: DataFrame, d: int, nodes: DataFrame, label: str, densities: Sequence[int]) -> Lists:
    """Exact cuts of all densities from ``mine.position_counts``, in one job."""
    values = places.join(nodes.select("id", F.col(label).alias("x")), "id").where("x is not null")
    wanted = nodes.sparkSession.createDataFrame([(i, j, n) for n in densities for i in range(1, d + 1) for j in range(1, n)], "dim int, j int, parts int")
    rows = ranked(values.groupBy("dim", "x").agg(F.sum("n").alias("n")), wanted).collect()
    return {n: tuple(tuple(sorted(r["cut"] for r in rows if (r["parts"], r["dim"]) == (n, i))) for i in range(1, d + 1)) for n in densities}


def _digits(x: Column, lists: Lists, prefix: str) -> list[Column]:
    """The digits of a node's label at every position, for every density."""
    return [digit(x, c).alias(f"{prefix}{i}_{n}") for n, by in lists.items() for i, c in enumerate(by)]


def _placed(frags: DataFrame, shape: Shape, nodes: DataFrame) -> DataFrame:
    """Fragments with what ``nodes`` has for each position: columns that end in the position, or in it and a density."""
    rows = frags
    for i, c in enumerate(mine.positions(shape)):
        own = [x for x in nodes.columns if x != "id" and x[1:].split("_")[0] == str(i)]
        rows = rows.join(nodes.select(F.col("id").alias(c), *own), c)
    return rows


def _cell(prefix: str, n: int, d: int) -> Column:
    return sum((F.col(f"{prefix}{i}_{n}").cast("long") * F.lit(n**i) for i in range(d)), F.lit(0).cast("long"))


def indexes(frags: DataFrame, shape: Shape, g: CapacityGraph, lists: Lists) -> dict[int, CellIndex]:
    """An index for each density, its directory counted, its rows made when they are asked for. One label, of nodes."""
    (label,), d = g.node_labels, shape.n_nodes
    nodes = durable(g.nodes.select("id", *_digits(F.col(label), lists, "b")), "digits")
    cells = [_cell("b", n, d).alias(f"cell{n}") for n in lists]
    counted = durable(_placed(frags, shape, nodes).groupBy(*cells).agg(F.count("*").alias("n")), "directory")
    rows, out = mine.with_labels(frags, shape, g), {}
    for n, cut in lists.items():
        cell = F.col(f"cell{n}")
        split = [(F.floor(cell / n**i) % n).cast("smallint").alias(b) for i, b in enumerate(bs(d))]
        directory = counted.groupBy(cell.alias("cell")).agg(F.sum("n").alias("n")).withColumnRenamed("cell", f"cell{n}").select(*split, cell.alias("cell"), "n")
        out[n] = CellIndex(shape, with_cells(rows, cut), cut, tuple(mine.dimensions(shape, g)), directory)
    return out


def comparisons(by: Mapping[int, CellIndex], needs: search.Needs) -> DataFrame:
    """(density, scan, plain, skip, n_full, n_partial)."""
    out = None
    for n, index in by.items():
        row = search.count_comparisons(index, needs).select(F.lit(n).alias("density"), "*")
        out = row if out is None else out.unionByName(row)
    return out


def moves(frags: DataFrame, shape: Shape, g: CapacityGraph, lists: Lists, batch: DataFrame) -> DataFrame:
    """(density, n_updates, n_stay, n_move, ops) of a batch (id, value), as ``update.summary`` counts them for one density."""
    (label,), d = g.node_labels, shape.n_nodes
    old = F.col(label)
    new = F.when(F.col("hit"), F.col("value")).otherwise(old)
    nodes = g.nodes.join(batch.select("id", "value", F.lit(True).alias("hit")), "id", "left")
    hits = [F.coalesce("hit", F.lit(False)).alias(f"h{i}") for i in range(d)]
    nodes = durable(nodes.select("id", *_digits(old, lists, "o"), *_digits(new, lists, "w"), *hits), "digits")
    rows = _placed(frags, shape, nodes).where(" or ".join(f"h{i}" for i in range(d)))
    moved = [F.count_if(~_cell("o", n, d).eqNullSafe(_cell("w", n, d))).alias("n") for n in lists]
    total = rows.agg(F.count("*").alias("all"), F.array(*[F.struct(F.lit(n).alias("density"), m) for n, m in zip(lists, moved, strict=True)]).alias("by"))
    return total.select("all", F.inline("by")).select("density", F.col("all").alias("n_updates"), (F.col("all") - F.col("n")).alias("n_stay"), F.col("n").alias("n_move"), (2 * F.col("n")).alias("ops"))
