"""Shapes, decomposition, covers and cost formulas: no Spark needed."""

import itertools
import math
import random

import pytest

from capmatch.plans import analytic, canon, cover
from capmatch.plans.canon import EDGE, PATH2, PATH3, STAR3, TRIANGLE, Shape
from capmatch.plans.decompose import oriented_count, request_fragments
from capmatch.plans.model import RequestGraph
from capmatch.workloads import REQUESTS, STAR10


def test_relabelled_graphs_share_a_code():
    rng = random.Random(3)
    for shape in canon.shapes(6):
        names = rng.sample(range(100), shape.n_nodes)
        edges = [(names[u], names[v]) for u, v in shape.edges]
        rng.shuffle(edges)
        assert Shape.of(edges) == shape


def test_shape_counts_by_edges():
    assert [len(canon.shapes_of(m)) for m in range(1, 8)] == [1, 1, 3, 5, 12, 30, 79]
    assert [len(canon.shapes(m)) for m in (1, 2, 3)] == [1, 2, 5]
    assert {EDGE, PATH2, TRIANGLE, STAR3, PATH3} == set(canon.shapes(3))


def test_automorphisms():
    assert [s.n_aut for s in (EDGE, PATH2, TRIANGLE, STAR3, PATH3)] == [2, 2, 6, 6, 2]


def test_star10_fragments():
    assert oriented_count(request_fragments(STAR10, (EDGE, PATH2))) == 110
    assert oriented_count(request_fragments(STAR10, (STAR3,))) == 720


def test_requests_are_checked():
    with pytest.raises(ValueError):
        RequestGraph.of({"a": 1.0}, "aa")
    with pytest.raises(ValueError):
        RequestGraph.of({"a": 1.0, "b": 1.0, "c": 1.0, "d": 1.0}, "ab cd")
    with pytest.raises(ValueError):
        RequestGraph.of({"a": ("xx", 1.0), "b": 1.0}, "ab")


TAILTRI = {"ab": 4112, "bc": 4112, "ac": 4112, "ad": 2164, "ab_ac": 27022, "ab_bc": 27022, "ac_bc": 27022, "ab_ad": 14103, "ac_ad": 14103}


def test_cover_of_the_tailed_triangle():
    q = REQUESTS["tailtri"].request
    two = request_fragments(q, (EDGE, PATH2))
    sizes = {f: TAILTRI[f.name] for f in two}
    chosen = cover.greedy(q, two, sizes)
    assert {f.name for f in chosen} == {"ab_ad", "ac_bc"} and abs(cover.cost([sizes[f] for f in chosen]) - 19.759) < 1e-3
    best = cover.exact(q, two, sizes)
    assert abs(cover.cost([sizes[f] for f in best]) - 19.759) < 1e-3
    three = request_fragments(q, canon.shapes(3))
    sizes3 = {f: TAILTRI.get(f.name, {"ab_ac_bc": 4956, "ab_ac_ad": 85874}.get(f.name, 90562)) for f in three}
    chosen = cover.greedy(q, three, sizes3)
    assert {f.name for f in chosen} == {"ab_ac_bc", "ad"} and abs(cover.cost([sizes3[f] for f in chosen]) - 16.188) < 1e-3
    assert [f.name for f in cover.join_order(chosen, sizes3)] == ["ad", "ab_ac_bc"]


def test_greedy_is_within_the_harmonic_bound():
    rng = random.Random(5)
    for shape in canon.shapes(5):
        names = "abcdefg"[: shape.n_nodes]
        q = RequestGraph.of({v: 0.5 for v in names}, [(names[u], names[v]) for u, v in shape.edges])
        parts = request_fragments(q, canon.shapes(3))
        sizes = {f: rng.randint(2, 10**6) for f in parts}
        greedy, best = (cover.cost([sizes[f] for f in c(q, parts, sizes)]) for c in (cover.greedy, cover.exact))
        bound = sum(1 / i for i in range(1, len(cover.elements(q)) + 1))
        assert best - 1e-9 <= greedy <= bound * best + 1e-9
        for c in cover.COVERS.values():
            assert cover.is_cover(q, c(q, parts, sizes))


def test_printed_costs():
    assert round(analytic.partial_cells(4, 10)) == 505
    assert analytic.expected_plain(4, 10, 1e7) == pytest.approx(2.02e6)
    assert 720 * analytic.expected_plain(4, 10, 1e7) == pytest.approx(1454.4e6)
    assert analytic.expected_skip(4, 10, 1e7) == pytest.approx(665_500)
    assert analytic.ratio_scan(7, 25) == pytest.approx(0.00079, abs=5e-6)
    assert analytic.ratio_plain(7, 25) == pytest.approx(0.17932, abs=5e-6)
    assert analytic.tree_update_seconds(5e6) > 300


@pytest.mark.parametrize("d,density", [(2, 4), (3, 3), (2, 7)])
def test_average_comparisons_over_all_cells(d, density):
    """Counting every request digit against every cell gives the closed forms."""
    grid = list(itertools.product(range(density), repeat=d))
    skip = plain = full = 0
    for q in grid:
        for b in grid:
            if all(x > y for x, y in zip(b, q)):
                full += 1
            elif all(x >= y for x, y in zip(b, q)):
                plain += d
                skip += sum(x == y for x, y in zip(b, q))
    n, cells = density**d, len(grid)
    assert skip / cells == pytest.approx(analytic.expected_skip(d, density, n))
    assert plain / cells == pytest.approx(analytic.expected_plain(d, density, n))
    assert full / cells / n == pytest.approx(analytic.full_share(d, density))


def test_cells_by_number_of_ties():
    d, lam = 3, 4
    for k in range(d + 1):
        found = sum(1 for q in itertools.product(range(lam), repeat=d) for b in itertools.product(range(lam), repeat=d) if all(x >= y for x, y in zip(b, q)) and sum(x == y for x, y in zip(b, q)) == k)
        assert found == math.comb(d, k) * lam**k * (lam * (lam - 1) // 2) ** (d - k)


def test_update_operations_of_random_moves():
    rng, d, lam = random.Random(1), 2, 4
    moves = sum(tuple(rng.randrange(lam) for _ in range(d)) != tuple(rng.randrange(lam) for _ in range(d)) for _ in range(20_000))
    assert 2 * moves / 20_000 == pytest.approx(analytic.expected_ops(d, lam), rel=0.05)
