"""Label updates: which fragments they touch, which of these leave their cell, and how the index follows.

Updates are (id, value, ts, seq) for a node label or (src, dst, value, ts, seq) for an edge label. Touched fragments
are found by one read of the index, or, for small batches, through node postings: only the postings of changed ids are
read, and labels are taken from the graph.
"""

from __future__ import annotations

from dataclasses import dataclass, replace
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import digit_free
from ..graphs import CapacityGraph, latest
from ..plans.canon import Shape
from ..sources.storage import durable, scratch_path
from . import mine, search
from .cells import CellIndex, bs, with_cells, xs

__all__ = ["Applied", "LateIndex", "Postings", "apply", "cell_skew", "compact", "events", "latest", "needs_rebuild", "newest", "summary", "touched"]

#: Changed ids that are sent to the posting files as a list; larger batches read the index once instead.
LISTED_IDS = 5_000
#: Files of postings by hash of the node id.
POSTING_PARTS = 64


def newest(updates: DataFrame) -> DataFrame:
    """(id, value) or (src, dst, value): what is updated twice in a batch counts with its last value."""
    if "id" in updates.columns:
        return latest(updates)
    ends = updates.select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst"), "value", "ts", "seq")
    return ends.groupBy("src", "dst").agg(F.max_by("value", F.struct("ts", "seq")).alias("value"))


def _dims(index: CellIndex, label: str) -> list[tuple[list[Column], str]]:
    """(key, label column) of the dimensions that carry this label: a node's id, or the ends of an edge."""
    out = []
    for (kind, at, name), x in zip(index.dims, xs(index.d), strict=True):
        if name == label:
            ids = [F.col(index.ids[i]) for i in ((at,) if kind == "node" else at)]
            out.append((ids if kind == "node" else [F.least(*ids), F.greatest(*ids)], x))
    if not out:
        raise ValueError(f"the index has no label {label}")
    return out


def relabelled(index: CellIndex, rows: DataFrame, batch: DataFrame, label: str) -> tuple[DataFrame, dict[str, Column], Column]:
    """Rows joined with the batch once a dimension: the new labels by column, and whether any is new.

    A batch of bounded size is broadcast by Spark's own size check, so that the rows are read once and not moved.
    """
    hit, new, keys = F.lit(False), {}, [c for c in batch.columns if c in ("id", "src", "dst")]
    for i, (key, x) in enumerate(_dims(index, label)):
        side = batch.select(*[F.col(c).alias(f"_k{i}_{c}") for c in keys], F.col("value").alias(f"_u{i}"), F.lit(True).alias(f"_h{i}"))
        rows = rows.join(side, reduce(lambda a, b: a & b, [k == F.col(f"_k{i}_{c}") for k, c in zip(key, keys, strict=True)]), "left")
        hit = hit | F.coalesce(F.col(f"_h{i}"), F.lit(False))
        new[x] = F.when(F.col(f"_h{i}"), F.col(f"_u{i}")).otherwise(F.col(x))
    return rows, new, hit


@dataclass(frozen=True)
class Postings:
    """In which fragments a node occurs, stored by hash of the id and sorted by it: a few ids are read from a few pages."""

    shape: Shape
    table: DataFrame

    @staticmethod
    def store(frags: DataFrame, shape: Shape, path: str | None = None) -> Postings:
        spark = frags.sparkSession
        path = path or scratch_path(spark, "postings")
        rows = mine.node_postings(frags, shape).drop("pos").withColumn("part", F.pmod(F.xxhash64("id"), F.lit(POSTING_PARTS)).cast("int"))
        rows.repartition("part", "id").sortWithinPartitions("part", "id").write.mode("overwrite").partitionBy("part").parquet(path)
        return Postings.load(spark, shape, path)

    @staticmethod
    def load(spark: SparkSession, shape: Shape, path: str) -> Postings:
        names = ", ".join(f"{c} bigint" for c in ("id", *mine.positions(shape)))
        return Postings(shape, spark.read.schema(names + ", part int").parquet(path))

    def of(self, ids: list[int]) -> DataFrame:
        """Fragments (n1..nk) with one of these nodes, once each; the list and its parts are pushed to the scan."""
        parts = self.table.sparkSession.createDataFrame([(i,) for i in ids], "id bigint").select(F.pmod(F.xxhash64("id"), F.lit(POSTING_PARTS)).cast("int")).distinct().collect()
        rows = self.table.where(F.col("part").isin([r[0] for r in parts]) & F.col("id").isin(ids))
        return rows.select(*mine.positions(self.shape)).distinct()


def touched(index: CellIndex, batch: DataFrame, label: str, postings: Postings | None = None, g: CapacityGraph | None = None) -> DataFrame:
    """The index rows with a changed node or edge, once each, with the new labels as y1..yd.

    With ``postings`` and ``g`` (the graph under the labels before the batch) a batch of at most LISTED_IDS nodes
    reads their postings only, and labels, digits and cells are made anew from the graph; the index isn't read.
    """
    rows = index.table
    if postings is not None and g is not None and "id" in batch.columns:
        ids = [r["id"] for r in batch.select("id").limit(LISTED_IDS + 1).collect()]
        if len(ids) <= LISTED_IDS:
            rows = with_cells(mine.with_labels(postings.of(ids), index.shape, g), index.cuts).select(*index.table.columns)
    rows, new, hit = relabelled(index, rows, batch, label)
    return rows.where(hit).select(*index.table.columns, *[new.get(x, F.col(x)).alias(f"y{i + 1}") for i, x in enumerate(xs(index.d))])


def recelled(index: CellIndex, rows: DataFrame) -> DataFrame:
    """Rows under their new labels: x from y, digits and cell anew, ``old_cell`` kept."""
    old = rows.select(*index.ids, F.col("cell").alias("old_cell"), *[F.col(f"y{i + 1}").alias(x) for i, x in enumerate(xs(index.d))])
    return with_cells(old, index.cuts).withColumnRenamed("cell", "new_cell")


def events(index: CellIndex, batch: DataFrame, label: str) -> DataFrame:
    """(n1..nk, old_cell, new_cell, event): stay or move for each touched fragment."""
    return _changes(index, recelled(index, touched(index, batch, label)))


def _changes(index: CellIndex, fresh: DataFrame) -> DataFrame:
    moved = F.when(F.col("old_cell").eqNullSafe(F.col("new_cell")), "stay").otherwise("move")
    return fresh.select(*index.ids, "old_cell", "new_cell", moved.alias("event"))


def summary(changes: DataFrame) -> DataFrame:
    """Touched fragments, stays, moves and list operations (two for a move)."""
    count = lambda e: F.count_if(F.col("event") == e)
    return changes.agg(F.count("*").alias("n_updates"), count("stay").alias("n_stay"), count("move").alias("n_move"), (2 * count("move")).alias("ops"))


@dataclass(frozen=True)
class Applied:
    """The index after a batch, the events, and for ``late_label`` the late index and the graph under the new labels."""

    index: CellIndex
    changes: DataFrame
    late: LateIndex | None = None
    graph: CapacityGraph | None = None


@dataclass(frozen=True)
class LateIndex:
    """Ids, digits and cells only; labels stay with the graph and are joined when read, for ties alone."""

    shape: Shape
    placed: DataFrame
    cuts: tuple[tuple[float, ...], ...]
    dims: tuple[tuple, ...]
    graph: CapacityGraph

    def with_labels(self) -> CellIndex:
        """The same as an index with label columns, for joins and covers."""
        rows = mine.with_labels(self.placed, self.shape, self.graph, keep=[*bs(len(self.dims)), "cell"])
        return CellIndex(self.shape, rows, self.cuts, self.dims)

    def probe(self, needs: search.Needs) -> DataFrame:
        """Id tuples that meet the needs: rows that their digits prove need no label, only the others are joined."""
        names, index = mine.positions(self.shape), CellIndex(self.shape, self.placed, self.cuts, self.dims)
        opened, free = search.openness(index, needs), F.lit(True)
        for b, q, n in zip(bs(index.d), search.digits(index, needs), needs, strict=True):
            if n is not None:
                free = free & digit_free(F.col(b), q, n[0])
        rows = self.placed.where(opened)
        tied = mine.with_labels(rows.where(~free).select(*names), self.shape, self.graph)
        return rows.where(free).select(*names).unionByName(tied.where(search.condition(index, needs, "scan")).select(*names))


def moved_directory(index: CellIndex, fresh: DataFrame) -> DataFrame:
    """The directory after the moves: each takes one from its old cell and adds one to its new cell. Small, and written."""
    d, size, digits = index.d, 1, []
    for n in index.density:
        digits.append((F.floor(F.col("old_cell") / size) % n).cast("smallint"))
        size *= n
    gone = fresh.groupBy("old_cell").agg((-F.count("*")).alias("n")).select(*[c.alias(b) for c, b in zip(digits, bs(d), strict=True)], F.col("old_cell").alias("cell"), "n")
    come = fresh.groupBy(*bs(d), F.col("new_cell").alias("cell")).agg(F.count("*").alias("n"))
    both = index.directory().unionByName(gone).unionByName(come)
    return durable(both.groupBy(*bs(d), "cell").agg(F.sum("n").alias("n")).where("n > 0"), "directory")


def apply(index: CellIndex, updates: DataFrame, label: str = "cpu", strategy: str = "rewrite", g: CapacityGraph | None = None, postings: Postings | None = None) -> Applied:
    """The index after a batch, by one of three strategies with equal results.

    ``rewrite``: all rows are read once and written with new labels. ``delta``: only touched rows are written, into the
    one delta table of the index that hides their old versions until ``compact``. ``late_label`` (needs ``g`` under the
    labels before the batch): labels stay in the graph's tables; a stay costs nothing, of the index only the digits of
    moved fragments are written.
    """
    batch = newest(updates)
    if strategy == "rewrite":
        rows, new, _ = relabelled(index, index.table, batch, label)
        rows = with_cells(rows.select(*index.ids, *[new.get(x, F.col(x)).alias(x) for x in xs(index.d)]), index.cuts)
        return Applied(CellIndex(index.shape, rows, index.cuts, index.dims), events(index, batch, label))
    if strategy not in ("delta", "late_label"):
        raise ValueError(f"unknown strategy {strategy}")
    if strategy == "late_label" and g is None:
        raise ValueError("late labels are read from the graph: give g, under the labels before the batch")
    fresh = durable(recelled(index, touched(index, batch, label, postings, g)), "touched")
    changes = _changes(index, fresh)
    if strategy == "delta":
        return Applied(merged(index, fresh), changes)
    moves = fresh.where(~F.col("old_cell").eqNullSafe(F.col("new_cell")))
    kept = index.table.drop(*xs(index.d)).join(F.broadcast(moves.select(*index.ids)) if _small(moves) else moves.select(*index.ids), index.ids, "left_anti")
    placed = kept.unionByName(moves.withColumnRenamed("new_cell", "cell").select(*kept.columns))
    after = relabelled_graph(g, batch, label)
    late = LateIndex(index.shape, placed, index.cuts, index.dims, after)
    return Applied(late.with_labels(), changes, late, after)


def _small(rows: DataFrame, most: int = 100_000) -> bool:
    return rows.limit(most + 1).count() <= most


def merged(index: CellIndex, fresh: DataFrame) -> CellIndex:
    """``index`` under the rows of ``fresh`` (as ``recelled`` gives them): one delta over one base, however many batches."""
    columns = index.table.columns
    base = index.base if index.base is not None else index.table
    delta = fresh.withColumnRenamed("new_cell", "cell").select(*columns)
    if index.delta is not None:
        delta = delta.unionByName(index.delta.join(delta.select(*index.ids), index.ids, "left_anti"))
    delta = durable(delta, "delta")
    return over(replace(index, base=base, cells=moved_directory(index, fresh)), delta)


def over(index: CellIndex, delta: DataFrame) -> CellIndex:
    """The base of ``index`` under a delta table."""
    rows = index.base.join(delta.select(*index.ids), index.ids, "left_anti").unionByName(delta.select(*index.base.columns))
    return replace(index, table=rows, delta=delta)


def relabelled_graph(g: CapacityGraph, batch: DataFrame, label: str) -> CapacityGraph:
    """The graph under the labels after the batch: one small table, written."""
    keys = [c for c in batch.columns if c in ("id", "src", "dst")]
    old = g.nodes if keys == ["id"] else g.edges
    rows = old.join(batch.select(*keys, F.col("value").alias("_new"), F.lit(True).alias("_hit")), keys, "left")
    rows = durable(rows.withColumn(label, F.when(F.col("_hit"), F.col("_new")).otherwise(F.col(label))).select(*old.columns), "labels")
    return replace(g, nodes=rows) if keys == ["id"] else replace(g, edges=rows)


def compact(index: CellIndex) -> CellIndex:
    """Base and delta written as one clustered table."""
    return index.stored("compacted")


def cell_skew(index: CellIndex) -> DataFrame:
    """Largest cell against the mean of all cells of the grid."""
    size = 1
    for n in index.density:
        size *= n
    return index.directory().agg(F.max("n").alias("largest"), F.sum("n").alias("fragments"), F.count("*").alias("cells"), (F.max("n") * size / F.sum("n")).alias("skew"))


def needs_rebuild(index: CellIndex, skew: float = 2.0) -> bool:
    """Drift check by dimension: some slice holds ``skew`` times its equal share."""
    counts = index.table.select(F.inline(F.array(*[F.struct(F.lit(i).alias("dim"), F.col(b).alias("b")) for i, b in enumerate(bs(index.d))])))
    rows = counts.groupBy("dim", "b").count().groupBy("dim").agg((F.max("count") / F.sum("count")).alias("share")).collect()
    return any(r["share"] * index.density[r["dim"]] > skew for r in rows)


def fresher(new_ts: Column, new_seq: Column, old_ts: Column, old_seq: Column) -> Column:
    """A late update, older than what was applied, must lose."""
    return old_ts.isNull() | (F.struct(new_ts.alias("t"), new_seq.alias("s")) > F.struct(old_ts.alias("t"), old_seq.alias("s")))
