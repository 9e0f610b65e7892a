"""Column builders: slices, digits, cells, regions. All of them compile into whole-stage code."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column
from pyspark.sql import functions as F

from ..plans.model import Need, satisfied

EXCLUDED, FULL, PARTIAL = 1, 2, 3


def digit(x: Column, cuts: Sequence[float]) -> Column:
    """Number of cut points <= x, by binary choice; null for a null label.

    Ties never straddle a cut: a larger digit implies a larger value.
    """

    def choose(low: int, high: int) -> Column:
        if low == high:
            return F.lit(low)
        mid = (low + high) // 2
        return F.when(x >= F.lit(float(cuts[mid])), choose(mid + 1, high)).otherwise(choose(low, mid))

    return F.when(x.isNotNull(), choose(0, len(cuts))).cast("smallint")


def digit_of(value: float, cuts: Sequence[float]) -> int:
    return sum(c <= value for c in cuts)


def cell_id(digits: Sequence[Column], density: Sequence[int]) -> Column:
    """Mixed-radix number of a cell, the first dimension least significant."""
    size, out = 1, F.lit(0).cast("long")
    for d, n in zip(digits, density, strict=True):
        out = out + d.cast("long") * F.lit(size).cast("long")
        size *= n
    if size >= 2**63:
        raise ValueError("the grid has more cells than a long can number; lower the density")
    return out


def cell_code(cell: Column, density: int, d: int) -> Column:
    """The cell number written in base ``density``, padded to d places."""
    return F.lpad(F.lower(F.conv(cell.cast("string"), 10, density)), d, "0")


def digit_tie(b: Column, bq: int) -> Column:
    return b == F.lit(bq)


def digit_free(b: Column, bq: int, op: str) -> Column:
    """The digit alone proves the need."""
    q = F.lit(bq)
    return {"le": b > q, "lt": b > q, "ge": b < q, "gt": b < q, "ne": b != q, "eq": F.lit(False)}[op]


def digit_open(b: Column, bq: int, op: str) -> Column:
    """The digit doesn't rule the need out: the conjunct that is pushed to the scan."""
    q = F.lit(bq)
    return {"le": b >= q, "lt": b >= q, "ge": b <= q, "gt": b <= q, "ne": F.lit(True), "eq": b == q}[op]


def digit_skip(b: Column, x: Column, bq: int, need: Need) -> Column:
    """A dimension's check: open by its digit, and free by it or compared."""
    op = need[0]
    return digit_open(b, bq, op) & (digit_free(b, bq, op) | satisfied(x, need))


def region(digits: Sequence[Column], query: Sequence[int | None], ops: Sequence[str]) -> Column:
    """FULL, PARTIAL or EXCLUDED for a cell against a request fragment; None dimensions are free."""
    used = [(b, q, op) for b, q, op in zip(digits, query, ops, strict=True) if q is not None]
    all_free, all_open = F.lit(True), F.lit(True)
    for b, q, op in used:
        all_free, all_open = all_free & digit_free(b, q, op), all_open & digit_open(b, q, op)
    return F.when(all_free, FULL).when(all_open, PARTIAL).otherwise(EXCLUDED)


def ties(digits: Sequence[Column], query: Sequence[int | None]) -> Column:
    """Dimensions that a partial cell has to compare."""
    out = F.lit(0)
    for b, q in zip(digits, query, strict=True):
        if q is not None:
            out = out + digit_tie(b, q).cast("int")
    return out


def dominates(available: Column, required: Column) -> Column:
    """Every element of one array reaches the other's at its place."""
    return F.forall(F.zip_with(available, required, lambda a, r: a >= r), lambda x: F.coalesce(x, F.lit(False)))
