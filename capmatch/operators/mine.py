"""Mining: every occurrence of a shape in a capacity graph, once, with its labels."""

from __future__ import annotations

from collections.abc import Iterable, Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..graphs import CapacityGraph
from ..plans.canon import Shape, automorphisms


def positions(shape: Shape) -> list[str]:
    return [f"n{i + 1}" for i in range(shape.n_nodes)]


def _representative(shape: Shape) -> Column:
    """The id tuple is the least among its automorphic readings."""
    name = positions(shape)
    own = F.struct(*[F.col(c).alias(f"k{i}") for i, c in enumerate(name)])
    out = F.lit(True)
    for p in automorphisms(shape)[1:]:
        out = out & (own <= F.struct(*[F.col(name[j]).alias(f"k{i}") for i, j in enumerate(p)]))
    return out


def fragments(g: CapacityGraph, shape: Shape, orientation: str = "canonical", salt: int = 1) -> DataFrame:
    """(n1..nk) of each occurrence: one row for it, or with ``orientation='all'`` one for each automorphic reading.

    Grows along the canonical visiting order: a new node by an equi-join with the
    two-way edges, every further edge to it by a left semi join; nodes differ by a
    residual condition. With ``salt`` > 1 the growing joins are dealt by (node, salt),
    so the neighbours of a hub spread over that many tasks.
    """
    both = g.both_ways.select("u", "v")
    name = positions(shape)
    rows = both.select(F.col("u").alias("n1"), F.col("v").alias("n2"))
    if orientation == "canonical" and shape.n_nodes == 2:
        return rows.where("n1 < n2")
    back = {i: sorted(min(e) for e in shape.edges if max(e) == i) for i in range(1, shape.n_nodes)}
    for i in range(2, shape.n_nodes):
        first, *closing = back[i]
        new = name[i]
        step = both.select(F.col("u").alias("_from"), F.col("v").alias(new))
        on = F.col(name[first]) == F.col("_from")
        if salt > 1:
            step = step.withColumn("_salt", F.pmod(F.xxhash64(new), F.lit(salt)).cast("int"))
            rows = rows.withColumn("_deal", F.explode(F.sequence(F.lit(0), F.lit(salt - 1))))
            on = on & (F.col("_deal") == F.col("_salt"))
        rows = rows.join(step, on).select(*name[:i], new)
        for other in name[:i]:
            if other != name[first]:
                rows = rows.where(F.col(new) != F.col(other))
        for j in closing:
            rows = rows.join(both.select(F.col("u").alias(name[j]), F.col("v").alias(new)), [name[j], new], "left_semi")
    rows = rows.select(*name)
    return rows.where(_representative(shape)) if orientation == "canonical" else rows


def catalog(g: CapacityGraph, shapes: Sequence[Shape]) -> dict[Shape, DataFrame]:
    return {s: fragments(g, s) for s in shapes}


def support(g: CapacityGraph, shapes: Sequence[Shape]) -> DataFrame:
    """(shape code, n) for each shape, in one job."""
    parts = [fragments(g, s).agg(F.count("*").alias("n")).select(F.lit(s.code).alias("code"), "n") for s in shapes]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def select(g: CapacityGraph, shapes: Iterable[Shape], min_support: int = 0, max_rows: int | None = None) -> list[Shape]:
    """Shapes with enough occurrences and, where a bound is given, not too many."""
    shapes = list(shapes)
    counts = {r["code"]: r["n"] for r in support(g, shapes).collect()}
    return [s for s in shapes if counts[s.code] >= min_support and (max_rows is None or counts[s.code] <= max_rows)]


def dimensions(shape: Shape, g: CapacityGraph) -> list[tuple[str, int | tuple[int, int], str]]:
    """What x1..xd are: node labels by label, then position; then edge labels by label, then edge."""
    nodes = [("node", i, label) for label in g.node_labels for i in range(shape.n_nodes)]
    return nodes + [("edge", e, label) for label in g.edge_labels for e in shape.edges]


def with_labels(frags: DataFrame, shape: Shape, g: CapacityGraph, keep: Sequence[str] = ()) -> DataFrame:
    """Adds x1..xd to the ids and the columns to ``keep``. Nodes (and edges) are joined by id once a position; small sides go by broadcast as Spark's size limit decides."""
    name, rows, column = positions(shape), frags, {}
    for i, c in enumerate(name):
        labels = [F.col(label).alias(f"_n{i}_{label}") for label in g.node_labels]
        rows = rows.join(g.nodes.select(F.col("id").alias(c), *labels), c)
        column |= {("node", i, label): f"_n{i}_{label}" for label in g.node_labels}
    if g.edge_labels:
        both = g.both_ways
        for k, (i, j) in enumerate(shape.edges):
            labels = [F.col(label).alias(f"_e{k}_{label}") for label in g.edge_labels]
            rows = rows.join(both.select(F.col("u").alias(name[i]), F.col("v").alias(name[j]), *labels), [name[i], name[j]])
            column |= {("edge", (i, j), label): f"_e{k}_{label}" for label in g.edge_labels}
    return rows.select(*name, *[F.col(column[d]).alias(f"x{t}") for t, d in enumerate(dimensions(shape, g), 1)], *keep)


def node_postings(frags: DataFrame, shape: Shape) -> DataFrame:
    """(id, pos, n1..nk): in which fragments a node occurs, and where."""
    at = F.array(*[F.struct(F.col(c).alias("id"), F.lit(i + 1).alias("pos")) for i, c in enumerate(positions(shape))])
    return frags.select(F.inline(at), *positions(shape)).select("id", "pos", *positions(shape))


def position_counts(frags: DataFrame, shape: Shape) -> DataFrame:
    """(dim, id, n): in how many fragments a node takes each position."""
    at = F.array(*[F.struct(F.lit(i + 1).alias("dim"), F.col(c).alias("id")) for i, c in enumerate(positions(shape))])
    return frags.select(F.inline(at)).groupBy("dim", "id").agg(F.count("*").alias("n"))


def posting_lists(frags: DataFrame, shape: Shape) -> DataFrame:
    """(id, fragments): the sorted id tuples of a node's fragments; for shapes whose hubs are small."""
    rows = node_postings(frags, shape)
    return rows.groupBy("id").agg(F.array_sort(F.collect_set(F.struct(*positions(shape)))).alias("fragments"))
