"""Closed forms of the cost model (labels of a fragment independent, digits uniform)."""

from __future__ import annotations


def expected_skip(d: int, density: int, n: float) -> float:
    """Label comparisons of a digit-skip probe: a partial cell compares only the dimensions whose digits tie."""
    return d * n / density**d * ((density + 1) / 2) ** (d - 1)


def partial_cells(d: int, density: int) -> float:
    """Average number of cells that are neither excluded nor fully inside."""
    return ((density + 1) / 2) ** d - ((density - 1) / 2) ** d


def expected_plain(d: int, density: int, n: float) -> float:
    """Comparisons if every dimension is compared in partial cells."""
    return d * n / density**d * partial_cells(d, density)


def expected_scan(d: int, n: float) -> float:
    return float(d * n)


def ratio_scan(d: int, density: int) -> float:
    return expected_skip(d, density, 1) / expected_scan(d, 1)


def ratio_plain(d: int, density: int) -> float:
    return 2 * (density + 1) ** (d - 1) / ((density + 1) ** d - (density - 1) ** d)


def expected_ops(d: int, density: int) -> float:
    """List operations of one update: a delete and an insert unless it stays in its cell."""
    return 2 * (1 - density**-d)


def build_cost(d: int, density: int, n: float) -> float:
    return max(density**d, d * n)


def full_share(d: int, density: int) -> float:
    return ((density - 1) / (2 * density)) ** d


def surviving_share(d: int, density: int) -> float:
    """Share of fragments in full or partial cells."""
    return ((density + 1) / (2 * density)) ** d


def tree_update_seconds(n_updates: float, rate: float = 16_000) -> float:
    return n_updates / rate
