"""Candidates of request fragments: region pruning and the digit-skip check."""

from __future__ import annotations

from collections.abc import Sequence
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import FULL, PARTIAL, digit, digit_free, digit_of, digit_open, digit_skip, region, ties
from ..plans.decompose import RequestFragment
from ..plans.model import Need, RequestGraph, satisfied
from .cells import CellIndex, bs, xs

Needs = Sequence[Need | None]


def needs_of(index: CellIndex, request: RequestGraph, nodes: Sequence[str]) -> list[Need | None]:
    """The need of each dimension when position i of the shape is read as nodes[i]."""
    return [
        request.need(nodes[at], label) if kind == "node" else request.edge_need(nodes[at[0]], nodes[at[1]], label)
        for kind, at, label in index.dims
    ]


def digits(index: CellIndex, needs: Needs) -> list[int | None]:
    return [None if n is None else digit_of(n[1], c) for n, c in zip(needs, index.cuts, strict=True)]


def _ops(needs: Needs) -> list[str]:
    return ["le" if n is None else n[0] for n in needs]


def condition(index: CellIndex, needs: Needs, check: str = "skip") -> Column:
    """``skip``: digits first, compared only where they tie. ``plain``: cells first, then every dimension of a
    partial cell. ``scan``: labels only."""
    b, x, q = [F.col(c) for c in bs(index.d)], [F.col(c) for c in xs(index.d)], digits(index, needs)
    used = [i for i, n in enumerate(needs) if n is not None]
    everything = reduce(lambda a, i: a & satisfied(x[i], needs[i]), used, F.lit(True))
    if check == "scan":
        return everything
    if check == "plain":
        where = region(b, q, _ops(needs))
        return (where == FULL) | ((where == PARTIAL) & everything)
    return reduce(lambda a, i: a & digit_skip(b[i], x[i], q[i], needs[i]), used, F.lit(True))


def openness(index: CellIndex, needs: Needs) -> Column:
    """The pushed part of the condition: digits alone."""
    q = digits(index, needs)
    parts = [digit_open(F.col(b), v, n[0]) for b, v, n in zip(bs(index.d), q, needs, strict=True) if n is not None]
    return reduce(lambda a, c: a & c, parts, F.lit(True))


def classify(index: CellIndex, needs: Needs) -> DataFrame:
    """The directory with the region and the number of tying dimensions of each cell."""
    b, q = [F.col(c) for c in bs(index.d)], digits(index, needs)
    return index.directory().withColumns({"region": region(b, q, _ops(needs)), "n_ties": ties(b, q)})


def probe(index: CellIndex, needs: Needs, check: str = "skip") -> DataFrame:
    """Id tuples whose labels meet the needs, positions as stored."""
    return index.table.where(openness(index, needs) if check != "scan" else F.lit(True)).where(condition(index, needs, check)).select(*index.ids)


def count_comparisons(index: CellIndex, needs: Needs) -> DataFrame:
    """One row: label comparisons of scan, plain and skip, fragments in full and partial cells, from the directory."""
    used = sum(n is not None for n in needs)
    n, part = F.col("n"), F.col("region") == PARTIAL
    total = lambda c: F.coalesce(F.sum(c), F.lit(0)).cast("long")
    return classify(index, needs).agg(
        total(n * used).alias("scan"),
        total(F.when(part, n * used).otherwise(0)).alias("plain"),
        total(F.when(part, n * F.col("n_ties")).otherwise(0)).alias("skip"),
        total(F.when(F.col("region") == FULL, n).otherwise(0)).alias("n_full"),
        total(F.when(part, n).otherwise(0)).alias("n_partial"),
    )


def candidates(index: CellIndex, request: RequestGraph, fragment: RequestFragment, check: str = "skip") -> DataFrame:
    """Mappings of the fragment: one column for each of its request nodes.

    A stored tuple is read in every automorphic way. All readings are tested in one
    scan; digits that no reading can use are pruned at the source.
    """
    nodes = sorted(fragment.nodes)
    readings, opened = [], []
    for names in fragment.orientations():
        needs = needs_of(index, request, names)
        at = dict(zip(names, index.ids, strict=True))
        readings.append(F.when(condition(index, needs, check), F.struct(*[F.col(at[v]).alias(v) for v in nodes])))
        opened.append(openness(index, needs))
    rows = index.table if check == "scan" else index.table.where(reduce(lambda a, b: a | b, opened))
    if len(readings) == 1:
        return rows.select(readings[0].alias("m")).where("m is not null").select("m.*")
    return rows.select(F.inline(F.array_compact(F.array(*readings))))


def partial(index: CellIndex, needs: Needs) -> Column:
    """Digits alone leave the need open but don't prove it: the cell has to be looked into."""
    q, free = digits(index, needs), F.lit(True)
    for b, v, n in zip(bs(index.d), q, needs, strict=True):
        if n is not None:
            free = free & digit_free(F.col(b), v, n[0])
    return openness(index, needs) & ~free


def sizes(indexes: dict, request: RequestGraph, fragments: Sequence[RequestFragment], estimate: bool = False, check: str = "skip") -> dict[RequestFragment, int]:
    """Candidate counts of all fragments in one job.

    Full cells are counted from the directory; rows are read of partial cells only, pruned
    by their digits. ``estimate`` reads the directories only and takes partial cells half.
    ``scan``, for the baseline, reads all rows of each shape's index.
    """
    parts = []
    for shape in dict.fromkeys(f.shape for f in fragments):
        index, full, open_, opened = indexes[shape], [], [], []
        for k, f in enumerate(fragments):
            if f.shape == shape:
                cells, rows = F.lit(0.0), F.lit(0)
                for names in f.orientations():
                    needs = needs_of(index, request, names)
                    r = region([F.col(b) for b in bs(index.d)], digits(index, needs), _ops(needs))
                    cells = cells + F.col("n") * F.when(r == FULL, 1.0).when(r == PARTIAL, 0.5 if estimate else 0.0).otherwise(0.0)
                    look = condition(index, needs, check) if check == "scan" else partial(index, needs) & condition(index, needs, check)
                    rows = rows + F.coalesce(look.cast("int"), F.lit(0))
                    opened.append(partial(index, needs))
                full.append(F.struct(F.lit(k).alias("k"), F.coalesce(F.ceil(F.sum(cells)), F.lit(0)).cast("long").alias("n")))
                open_.append(F.struct(F.lit(k).alias("k"), F.coalesce(F.sum(rows), F.lit(0)).cast("long").alias("n")))
        if check != "scan":
            parts.append(index.directory().agg(F.array(*full).alias("s")).select(F.inline("s")))
        if not estimate:
            rows = index.table if check == "scan" else index.table.where(reduce(lambda a, b: a | b, opened))
            parts.append(rows.agg(F.array(*open_).alias("s")).select(F.inline("s")))
    found = dict.fromkeys(range(len(fragments)), 0)
    for r in reduce(lambda a, b: a.unionByName(b), parts).collect():
        found[r["k"]] += r["n"]
    return {f: found[k] for k, f in enumerate(fragments)}


def bounds(index: CellIndex, request: RequestGraph, fragment: RequestFragment) -> DataFrame:
    """(low, high): the candidates of a fragment lie between those of full cells and those of full or partial ones."""
    low = high = F.lit(0)
    for names in fragment.orientations():
        needs = needs_of(index, request, names)
        r = region([F.col(b) for b in bs(index.d)], digits(index, needs), _ops(needs))
        low, high = low + F.when(r == FULL, F.col("n")).otherwise(0), high + F.when(r.isin(FULL, PARTIAL), F.col("n")).otherwise(0)
    return index.directory().agg(F.sum(low).cast("long").alias("low"), F.sum(high).cast("long").alias("high"))


#: Cells times requests that are broadcast; more are joined by a shuffle on the cell.
BROADCAST_CELLS = 500_000


def probe_many(index: CellIndex, wanted: DataFrame, ops: Sequence[str | None] | None = None, ends: Sequence[tuple[float, float] | None] | None = None, n_wanted: int | None = None) -> DataFrame:
    """Candidates of many request fragments in one job: rows of ``wanted`` are (frag, v1..vd), ``ops`` the operator of
    each dimension (le if not given; None: no need). ``ends`` and ``n_wanted``, the least and largest value of each
    dimension and the number of rows, are counted unless given.

    Cells are classified against all fragments on the directory (a theta join whose
    sides are the cells and the requests, not the data); rows that no fragment can use
    are pruned by their digits, what survives meets the fragments by an equi-join on the
    cell, and only ties are compared.
    """
    d = index.d
    ops = list(ops or ["le"] * d)
    used = [i for i in range(1, d + 1) if ops[i - 1] is not None]
    if ends is None or n_wanted is None:
        found = wanted.agg(F.count("*"), *[f(f"v{i}") for i in used for f in (F.min, F.max)]).first()
        n_wanted, ends = found[0], [None] * d
        for k, i in enumerate(used):
            ends[i - 1] = (found[2 * k + 1], found[2 * k + 2])
    if not n_wanted:
        return index.table.select(F.lit(None).cast("long").alias("frag"), *index.ids).limit(0)
    q, pruned = wanted, F.lit(True)
    for i in used:
        cuts, op = index.cuts[i - 1], ops[i - 1]
        q = q.withColumn(f"q{i}", digit(F.col(f"v{i}"), cuts))
        low, high = (digit_of(v, cuts) for v in ends[i - 1])
        b = F.col(f"b{i}")
        pruned = pruned & {"le": b >= low, "lt": b >= low, "ge": b <= high, "gt": b <= high, "eq": b.between(low, high), "ne": F.lit(True)}[op]

    def against(test) -> Column:
        return reduce(lambda a, i: a & test(F.col(f"b{i}"), F.col(f"q{i}"), ops[i - 1], i), used, F.lit(True))

    possible = against(lambda b, at, op, i: {"le": b >= at, "lt": b >= at, "ge": b <= at, "gt": b <= at, "eq": b == at, "ne": F.lit(True)}[op])
    cells = index.directory().where(pruned).join(F.broadcast(q), possible).drop("n", *bs(d))
    if index.n_cells * n_wanted <= BROADCAST_CELLS:
        cells = F.broadcast(cells)
    rows = index.table.where(pruned).join(cells, "cell")

    def holds(b: Column, at: Column, op: str, i: int) -> Column:
        x, v = F.col(f"x{i}"), F.col(f"v{i}")
        free = {"le": b > at, "lt": b > at, "ge": b < at, "gt": b < at, "ne": b != at, "eq": F.lit(False)}[op]
        return free | {"lt": x > v, "le": x >= v, "eq": x == v, "ne": x != v, "ge": x <= v, "gt": x < v}[op]

    return rows.where(against(holds)).select("frag", *index.ids)
