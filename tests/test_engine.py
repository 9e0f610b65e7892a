"""Grid, search, joins, updates and baselines on the given tables and on small fixtures."""

import itertools
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from capmatch import graphs
from capmatch import workloads as w
from capmatch.baselines import backtrack, tree
from capmatch.functions import FULL, PARTIAL, digit_of
from capmatch.graphs import CapacityGraph, capacity_graph
from capmatch.operators import cells, joins, match, mine, search, update
from capmatch.operators.cells import CellIndex
from capmatch.operators.nearest import closest, nearest
from capmatch.plans.canon import EDGE, PATH2, STAR3, TRIANGLE
from capmatch.plans.model import OPS, RequestGraph


def rows(df):
    return sorted(map(tuple, df.collect()))


def plane(spark):
    """Two dimensions, four slices: one fragment in the middle of each of the 16 cells."""
    data = [(i, 100 + i, i % 4 / 4 + 0.1, i // 4 / 4 + 0.1) for i in range(16)]
    table = cells.with_cells(spark.createDataFrame(data, "n1 long, n2 long, x1 double, x2 double"), [(0.25, 0.5, 0.75)] * 2)
    return CellIndex(EDGE, table, ((0.25, 0.5, 0.75),) * 2, (("node", 0, "cpu"), ("node", 1, "cpu")))


def test_regions_and_dimensions_to_compare(spark):
    ix = plane(spark)
    got = {r["cell"]: (r["region"], r["b1"] == 1, r["b2"] == 1) for r in search.classify(ix, [("le", 0.3), ("le", 0.3)]).collect()}
    assert {c for c, v in got.items() if v[0] == PARTIAL} == {5, 6, 7, 9, 13}
    assert {c for c, v in got.items() if v[0] == FULL} == {10, 11, 14, 15}
    assert {c: got[c][1:] for c in (5, 6, 7, 9, 13)} == {5: (True, True), 6: (False, True), 7: (False, True), 9: (True, False), 13: (True, False)}


@pytest.mark.parametrize("op", OPS)
def test_probe_equals_dominance_with_ties_and_nulls(spark, op):
    rng = random.Random(op)
    data = [(i, i + 1000, rng.choice([None, 0.1, 0.2, 0.2, 0.5, 0.7]), rng.random()) for i in range(300)]
    lists = ((0.2, 0.2, 0.5), (0.3, 0.6))
    ix = CellIndex(EDGE, cells.with_cells(spark.createDataFrame(data, "n1 long, n2 long, x1 double, x2 double"), lists), lists, (("node", 0, "cpu"), ("node", 1, "cpu")))
    for v in (0.1, 0.2, 0.35, 0.5, 0.9):
        want = rows(search.probe(ix, [(op, v), ("le", 0.4)], "scan"))
        assert rows(search.probe(ix, [(op, v), ("le", 0.4)])) == want == rows(search.probe(ix, [(op, v), ("le", 0.4)], "plain"))


def test_larger_digit_means_larger_value():
    rng = random.Random(9)
    for _ in range(500):
        cuts = sorted(rng.choice([0.1, 0.2, 0.5, 0.5, 0.8]) for _ in range(rng.randint(0, 6)))
        x, q = rng.choice([0.0, 0.1, 0.2, 0.5, 0.8, 0.9]), rng.choice([0.0, 0.1, 0.2, 0.5, 0.8, 0.9])
        if digit_of(x, cuts) > digit_of(q, cuts):
            assert x > q
        if digit_of(x, cuts) < digit_of(q, cuts):
            assert x < q


def test_golden_counters(spark, medium):
    want = {5: (14059, 40977, 58064, 122931, 688500), 15: (22537, 12381, 14158, 37143, 688500), 25: (24362, 7296, 7907, 21888, 688500)}
    # The stored order is centre, end, end with ends ascending; the fixture's is end, centre, end.
    for density, (full, partial, skip, plain, scan) in want.items():
        r = search.count_comparisons(w.index(spark, medium, "lattice", PATH2, density), [("le", 0.5), ("le", 0.2), ("le", 0.7)]).first()
        assert r["scan"] == scan and r["skip"] <= r["plain"] <= r["scan"]
        n = sum(x["n"] for x in w.index(spark, medium, "lattice", PATH2, density).directory().collect())
        assert n == 229_500
        assert abs(r["n_full"] - full) / full < 0.05 and abs(r["skip"] - skip) / skip < 0.05


def test_golden_mappings(spark, small):
    want = {"edge": 476, "path2": 2210, "triangle": 530, "star3": 172, "path3": 460, "cycle4": 72, "tailtri": 410, "k4": 456, "size7_k4tail": 690, "supply_star3": 168, "basket_triangle": 288, "clickpair_cycle4": 424}
    assert {k: w.matching(k)(spark, small).count() for k in want} == want


@pytest.mark.parametrize("options", [{"cover": "exact"}, {"cover": "everything"}, {"cover": "random"}, {"check": "plain"}, {"check": "scan"}, {"reduce": True}, {"estimate": True}, {"density": 2}, {"shapes": (EDGE,)}, {"shapes": (EDGE, PATH2, TRIANGLE, STAR3)}, {"join": "plain"}])
def test_answers_do_not_depend_on_the_plan(spark, small, options):
    assert rows(w.matching("tailtri", **options)(spark, small)) == rows(w.matching("tailtri")(spark, small))


def test_backtracking_agrees(spark, small):
    for name in ("cycle4", "tailtri", "k4", "basket_path3"):
        q = w.REQUESTS[name]
        g = w.graph(spark, small, q.graph)
        want = rows(w.matching(name)(spark, small))
        assert rows(backtrack.levelwise(g, q.request)) == want == rows(backtrack.dfs(g, q.request))
    size10 = w.REQUESTS["size10"]
    assert rows(w.matching("size10")(spark, small)) == rows(backtrack.levelwise(w.graph(spark, small, "lattice"), size10.request))


def test_orientation_all_has_every_reading(spark, small):
    g = w.graph(spark, small, "basket")
    for shape in (PATH2, TRIANGLE, STAR3):
        assert mine.fragments(g, shape, "all").count() == shape.n_aut * mine.fragments(g, shape).count()


def test_join_keys():
    assert joins.key_positions(["v1", "v2"], ["v2", "v3", "v5"]) == ([2], [1])
    assert joins.key_positions(["v1", "v2", "v3", "v5"], ["v3", "v5", "v4"]) == ([3, 4], [1, 2])


def test_first_r(spark, small):
    q = w.REQUESTS["path3"].request
    found = match.first_r(w.matching("path3")(spark, small), q, "a", 10)
    assert found.count() == 10 and match.is_compatible(w.graph(spark, small, "lattice"), q, found).where("not ok").count() == 0
    assert match.first_r(w.matching("no_result")(spark, small), q, "a", 10).count() == 0


def test_first_r_of_star10_looks_at_every_hub(spark):
    hub = spark.range(1000).where(F.pmod(F.xxhash64("id"), F.lit(16)) == 5).first()["id"]
    nodes = spark.createDataFrame([(i, 0.9) for i in (hub, *range(2000, 2010))], "id long, cpu double")
    g = capacity_graph(nodes, spark.createDataFrame([(hub, i) for i in range(2000, 2010)], "src long, dst long"))
    found = match.first_r(w.star10_rows({PATH2: cells.build(g, PATH2).stored()}), w.STAR10, "a", 100).collect()
    assert len(found) == 100 and all(r["a"] == hub and set(r) == {hub, *range(2000, 2010)} for r in found)


def test_star10_below_hubs_of_many_leaves(spark):
    """Hub 1 has nine able leaves of ten, hub 2 ten, hub 3 has 16: 2.9e10 mappings, that a chain of joins would build."""
    leaves = {1: range(100, 110), 2: range(200, 210), 3: range(300, 316)}
    nodes = [(i, 0.9) for i in leaves] + [(i, 0.1 if i == 104 else 0.3) for own in leaves.values() for i in own]
    g = capacity_graph(spark.createDataFrame(nodes, "id long, cpu double"), spark.createDataFrame([(h, i) for h, own in leaves.items() for i in own], "src long, dst long"))
    indexes = {PATH2: cells.build(g, PATH2).stored()}
    assert list(map(tuple, w.star10_least(indexes, 100).collect())) == [(2, *p) for p in itertools.islice(itertools.permutations(leaves[2]), 100)]
    g = capacity_graph(g.nodes.where("id not between 200 and 209"), g.edges.where("src <> 2"))
    found = w.star10_least({PATH2: cells.build(g, PATH2).stored()}, 100)
    assert list(map(tuple, found.collect())) == [(3, *p) for p in itertools.islice(itertools.permutations(leaves[3], 10), 100)]


@pytest.mark.parametrize("carried", [7, match.CARRIED])
def test_least_r_leaves_nothing_out(spark, monkeypatch, carried):
    monkeypatch.setattr(match, "CARRIED", carried)
    rng = random.Random(10)
    edges = sorted({(u, v) for u, v in ((rng.randrange(12), rng.randrange(12)) for _ in range(40)) if u < v})
    g = capacity_graph(spark.createDataFrame([(i, 0.9 if i in (3, 10) else 0.5) for i in range(12)], "id long, cpu double"), spark.createDataFrame(edges, "src long, dst long"))
    q = RequestGraph.of({"a": 0.5, "b": 0.5, "c": 0.5, "d": 0.9}, "ab bc cd")
    indexes = {s: cells.build(g, s).stored() for s in (EDGE, PATH2)}
    parts = {f.name: f for f in match.request_fragments(q, indexes)}
    sets = {f: search.candidates(indexes[f.shape], q, f) for f in parts.values()}
    both = {(u, v) for e in edges for u, v in (e, e[::-1])}
    want = [p for p in itertools.permutations(range(12), 4) if p[3] in (3, 10) and all(e in both for e in itertools.pairwise(p))]
    order = [parts["ab_bc"], parts["cd"]]
    for r in (0, 1, 20, len(want), len(want) + 5):
        assert list(map(tuple, match.least_r(order, sets, q, r).collect())) == want[:r]
    for wrong in ([parts["bc_cd"], parts["ab"]], [parts["ab_bc"]]):
        with pytest.raises(ValueError):
            match.least_r(wrong, sets, q, 5)


def test_distinct_times_automorphisms(spark, small):
    for name, aut in (("cycle4", 8), ("k4", 24), ("cycle5", 10)):
        assert w.matching(name)(spark, small).count() == aut * w.matching(name, distinct=True)(spark, small).count()


def test_index_round_trip(spark, small, tmp_path):
    ix = w.index(spark, small, "supply", PATH2)
    ix.save(str(tmp_path / "ix"))
    again = CellIndex.load(spark, str(tmp_path / "ix"))
    assert again.cuts == ix.cuts and again.dims == ix.dims and rows(again.table) == rows(ix.table)
    plan = search.probe(again, [("le", 0.5), ("le", 0.5), ("le", 0.5)])._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [" in plan and "GreaterThanOrEqual(b2" in plan and "PartitionFilters: [isnotnull(b1" in plan


def test_keyed_plans_have_no_nested_loop_or_python(spark, small):
    plan = w.matching("cycle4")(spark, small)._jdf.queryExecution().executedPlan().toString()
    assert not any(x in plan for x in ("CartesianProduct", "BroadcastNestedLoopJoin", "Python", "Arrow"))


@pytest.mark.parametrize("strategy", ["rewrite", "delta", "late_label"])
def test_updates_equal_a_rebuild(spark, small, strategy):
    g = w.memory_graph(spark, small)
    ix = w.memory_index(spark, small, 5)
    done = update.apply(ix, w.day_batch(spark, small), "mem", strategy, w.memory_graph(spark, small))
    batch = update.newest(w.day_batch(spark, small)).withColumnRenamed("value", "new")
    nodes = g.nodes.join(batch, "id", "left").select("id", F.coalesce("new", "mem").alias("mem"))
    fresh = mine.with_labels(mine.fragments(g, PATH2), PATH2, CapacityGraph(nodes, g.edges, ("mem",)))
    columns = ix.table.columns
    assert rows(done.index.table.select(*columns)) == rows(cells.with_cells(fresh, ix.cuts).select(*columns))
    s = update.summary(done.changes).first()
    assert s["n_stay"] + s["n_move"] == s["n_updates"] and s["ops"] == 2 * s["n_move"]
    if strategy == "delta":
        assert rows(update.compact(done.index).table.select(*columns)) == rows(done.index.table.select(*columns))


def test_update_goldens(spark, medium):
    want = {2: (51095, 61823), 5: (17900, 95018), 15: (5881, 107037), 25: (2558, 110360)}
    got = {}
    for density in want:
        s = update.summary(w.day_events(spark, medium, density)).first()
        assert s["n_updates"] == 112_918
        got[density] = (s["n_stay"], s["n_move"])
    moved = [got[d][1] for d in sorted(got)]
    assert moved == sorted(moved)  # finer grids move more
    for density, (stay, move) in want.items():
        assert abs(got[density][1] - move) / move < 0.06


def test_stay_is_still_visible(spark):
    """A label that changes inside its slice, across a request's threshold, must count at once."""
    nodes = spark.createDataFrame([(0, 0.5), (1, 0.5), (2, 0.1)], "id long, cpu double")
    edges = spark.createDataFrame([(0, 1), (1, 2)], "src long, dst long")
    ix = cells.build(CapacityGraph(nodes, edges), EDGE, 1)
    batch = spark.createDataFrame([(0, 0.9, "2024-01-01", 1)], "id long, value double, ts string, seq long")
    q = RequestGraph.of({"a": 0.8, "b": 0.2}, "ab")
    for strategy in ("rewrite", "delta", "late_label"):
        done = update.apply(ix, batch, "cpu", strategy, CapacityGraph(nodes, edges))
        assert [r["event"] for r in done.changes.collect()] == ["stay"]
        assert rows(match.match({EDGE: done.index}, q)) == [(0, 1)]


def test_batches_in_a_row(spark, small):
    """Two batches through one delta: rows, directory and compacted files as after a rebuild; postings find the same."""
    g, ix = w.memory_graph(spark, small), w.memory_index(spark, small, 5)
    postings = update.Postings.store(ix.table.select(*ix.ids), PATH2)
    second = spark.createDataFrame([(i, (i * 37 % 100) / 100, "2024-01-13", i) for i in range(0, 150, 11)], "id long, value double, ts string, seq long")
    for step, batch in enumerate((w.day_batch(spark, small), second)):
        small_batch = update.newest(batch)
        through = update.touched(ix, small_batch, "mem", postings, g)
        assert "n1" in through.columns and rows(through) == rows(update.touched(ix, small_batch, "mem"))
        done = update.apply(ix, batch, "mem", "delta", g, postings)
        g = update.relabelled_graph(g, small_batch, "mem")
        want = cells.with_cells(mine.with_labels(mine.fragments(g, PATH2), PATH2, g), ix.cuts)
        ix = done.index
        assert rows(ix.table.select(*want.columns)) == rows(want)
        counted = CellIndex(ix.shape, ix.table, ix.cuts, ix.dims).directory()
        assert rows(ix.directory()) == rows(counted) and ix.base is not None
        assert rows(search.probe(ix, [("le", 0.9)] * 3)) == rows(search.probe(ix, [("le", 0.9)] * 3, "scan"))
    assert rows(update.compact(ix).table.select(*want.columns)) == rows(want)
    plan = postings.of([3, 7])._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [part" in plan and "PushedFilters: [In(id" in plan or "In(id" in plan


def test_postings_are_not_used_for_large_batches(spark, small, monkeypatch):
    ix, g = w.memory_index(spark, small, 5), w.memory_graph(spark, small)
    monkeypatch.setattr(update, "LISTED_IDS", 2)
    batch = update.newest(w.day_batch(spark, small))
    assert rows(update.touched(ix, batch, "mem", update.Postings(PATH2, None), g)) == rows(update.touched(ix, batch, "mem"))


def test_late_labels_are_read_for_ties_only(spark, small):
    g, ix = w.memory_graph(spark, small), w.memory_index(spark, small, 5)
    done = update.apply(ix, w.day_batch(spark, small), "mem", "late_label", g)
    for needs in ([("le", 0.9)] * 3, [("le", 0.95), None, ("ge", 0.97)], [("eq", 1.0), ("ne", 1.0), None]):
        assert rows(done.late.probe(needs)) == rows(search.probe(done.index, needs, "scan"))
    assert not set(done.late.placed.columns) & {"x1", "x2", "x3"}


def test_edge_label_updates(spark, small):
    g = w.graph(spark, small, "basket")
    ix = cells.build(g, PATH2, 5).stored()
    some = g.edges.where("src % 3 = 0")
    batch = some.select(F.col("dst").alias("src"), F.col("src").alias("dst"), F.lit(0.81).alias("value"), F.lit("2024-01-01").alias("ts"), F.col("src").alias("seq"))
    g2 = update.relabelled_graph(g, update.newest(batch), "bw")
    assert g2.edges.where("bw = 0.81").count() >= some.count()
    want = cells.with_cells(mine.with_labels(mine.fragments(g2, PATH2), PATH2, g2), ix.cuts)
    for strategy in ("rewrite", "delta", "late_label"):
        done = update.apply(ix, batch, "bw", strategy, g)
        assert rows(done.index.table.select(*want.columns)) == rows(want)
    with pytest.raises(ValueError):
        update.touched(ix, batch, "mem")


def test_a_tree_that_takes_updates(spark, small):
    ix = w.memory_index(spark, small, 5)
    grown = tree.median_tree(ix, 16)
    fresh = update.recelled(ix, update.touched(ix, update.newest(w.day_batch(spark, small)), "mem"))
    after = update.apply(ix, w.day_batch(spark, small), "mem", "delta").index
    new = grown.updated(fresh)
    assert grown.rows.select("leaf").distinct().count() > 600  # leaves are as many as the rows need
    assert rows(new.rows.select(*ix.ids, "x1", "x2", "x3")) == rows(after.table.select(*ix.ids, "x1", "x2", "x3"))
    needs = [("le", 0.9), ("le", 0.95), ("ge", 0.2)]
    assert rows(tree.probe(new.rows, after, needs)) == rows(search.probe(after, needs))
    assert rows(new.placed(new.rows.drop("leaf")).select(*ix.ids, "leaf")) == rows(new.rows.select(*ix.ids, "leaf"))


def test_planning_reads_partial_cells_only(spark, small):
    ix, q = w.Indexes(spark, small, "lattice"), w.REQUESTS["tailtri"].request
    parts = match.request_fragments(q, ix)
    exact = search.sizes(ix, q, parts)
    assert exact == search.sizes(ix, q, parts, check="scan") == search.sizes(ix, q, parts, check="plain")
    assert exact == {f: search.candidates(ix[f.shape], q, f).count() for f in parts}
    f = parts[-1]
    index = ix[f.shape]
    seen = search.partial(index, search.needs_of(index, q, f.orientations()[0]))
    for names in f.orientations()[1:]:
        seen = seen | search.partial(index, search.needs_of(index, q, names))
    plan = index.table.where(seen)._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [" in plan and "(b1" in plan.split("PartitionFilters: [")[1][:200] and "GreaterThanOrEqual(b2" in plan
    assert "cells" not in index.directory().inputFiles()[0].rsplit("/", 2)[1]  # its own small file


def test_needs_on_labels_outside_the_index(spark, small):
    ix, g = w.Indexes(spark, small, "lattice"), w.graph(spark, small, "lattice_mem")
    q = RequestGraph.of({"a": {"cpu": 0.5, "mem": 0.9}, "b": {"cpu": 0.4}, "c": {"mem": ("lt", 0.95)}}, "ab bc")
    with pytest.raises(ValueError):
        match.match(ix, q).collect()
    with pytest.raises(ValueError):
        match.match_many(ix, {1: q}, 5)
    assert rows(match.match(ix, q, g=g)) == rows(backtrack.levelwise(g, q)) != []
    bw = RequestGraph.of({"a": 0.5, "b": 0.5}, "ab", edge_needs={("a", "b"): 99})
    with pytest.raises(ValueError):
        match.match(ix, bw, g=g).collect()
    basket = w.graph(spark, small, "basket")
    bare = {EDGE: cells.build(CapacityGraph(basket.nodes, basket.edges.select("src", "dst")), EDGE, 5)}
    high = RequestGraph.of({"a": 0.3, "b": 0.3, "c": 0.1}, "ab bc", edge_needs={("a", "b"): 0.9})
    assert rows(match.match(bare, high, g=basket)) == rows(backtrack.levelwise(basket, high)) != []


def test_many_requests_with_any_operator(spark, small):
    ix = w.Indexes(spark, small, "lattice")
    asked = {1: RequestGraph.of({"a": ("lt", 0.5), "b": ("ge", 0.4), "c": ("ne", 0.7)}, "ab bc"), 2: RequestGraph.of({"a": ("lt", 0.8), "b": ("ge", 0.6), "c": ("ne", 0.1)}, "ab bc")}
    asked |= {3: RequestGraph.of({"a": ("gt", 0.3), "b": 0.9}, "ab"), 4: RequestGraph.of({"a": 0.9, "b": {}}, "ab"), 5: RequestGraph.of({"a": 0.6, "b": 0.7, "c": 0.8, "d": 0.2}, "ab bc ca ad")}
    got = match.match_many(ix, asked, 10**6).collect()
    for i, q in asked.items():
        assert sorted(tuple(r["mapping"][v] for v in q.nodes) for r in got if r["req_id"] == i) == rows(match.match(ix, q)) != []


def test_early_stop(spark, small):
    ix, g = w.Indexes(spark, small, "lattice"), w.graph(spark, small, "lattice")
    for name in ("path3", "size7_k4tail", "no_result"):
        q = w.REQUESTS[name].request
        everything = set(rows(match.match(ix, q)))
        for r in (5, 10**6):
            for got in (rows(match.match(ix, q, r=r, order="any")), rows(backtrack.levelwise(g, q, r, "any"))):
                assert set(got) <= everything and len(got) == len(set(got)) == min(r, len(everything))
    q = w.REQUESTS["cycle4"].request
    distinct = match.match(ix, q, r=4, order="any", distinct=True)
    assert distinct.count() == 4 and match.distinct_subgraphs(distinct, q).count() == 4


def test_induced_matches(spark, small):
    ix, g, q = w.Indexes(spark, small, "lattice"), w.graph(spark, small, "lattice"), w.REQUESTS["path3"].request
    edges = {tuple(sorted(r)) for r in rows(g.edges.select("src", "dst"))}
    want = [m for m in rows(match.match(ix, q)) if not any(tuple(sorted((m[i], m[j]))) in edges for i, j in ((0, 2), (0, 3), (1, 3)))]
    assert rows(match.match(ix, q, g=g, induced=True)) == want != rows(match.match(ix, q))


def test_top_candidates(spark, small):
    ix, g, q = w.Indexes(spark, small, "lattice"), w.graph(spark, small, "lattice"), w.REQUESTS["tailtri"].request
    got = match.top_candidates(ix, q, g, 3).collect()
    cpu = dict(rows(g.nodes))
    for f in match.request_fragments(q, ix):
        nodes = sorted(f.nodes)
        every = sorted((-round(min(cpu[x] - q.need(v, "cpu")[1] for v, x in zip(nodes, m)), 9), list(m)) for m in rows(search.candidates(ix[f.shape], q, f)))
        assert [(-r["spare"], r["ids"]) for r in sorted(got, key=lambda r: r["place"]) if r["fragment"] == f.name] == every[:3]


def test_drift_check(spark, small):
    ix = w.memory_index(spark, small, 5)
    assert not update.needs_rebuild(w.index(spark, small, "lattice", PATH2), 2.0)
    flat = CellIndex(ix.shape, ix.table.withColumn("b1", F.lit(0).cast("smallint")), ix.cuts, ix.dims)
    assert update.needs_rebuild(flat, 2.0)


def test_approximate_cuts_are_near(spark, medium):
    ix = w.index(spark, medium, "lattice", PATH2)
    exact = cells.cut_lists(cells.cuts(ix.table, 3, 25), 3)
    for method in ("approx", "kll"):
        near = cells.cut_lists(cells.cuts(ix.table, 3, 25, method), 3)
        assert all(len(x) == len(y) and abs(a - b) < 0.01 for x, y in zip(exact, near) for a, b in zip(x, y))


def test_exact_cuts_of_labels_outside_the_unit_range(spark):
    values = [(i, float(x)) for i, x in enumerate([-50, 7, 7, 7, 1e6, 3, -2, 0, 11, 12, 13, 14])]
    got = {(r["j"], r["cut"]) for r in cells.cuts(spark.createDataFrame(values, "n1 long, x1 double"), 1, 4).collect()}
    ranked = sorted(x for _, x in values)
    assert got == {(j, ranked[-(-j * len(ranked) // 4) - 1]) for j in (1, 2, 3)}


def test_trees_find_what_the_grid_finds(spark, small):
    ix = w.index(spark, small, "supply", PATH2)
    want = rows(search.probe(ix, [("le", 0.4), ("ge", 0.8), ("le", 0.3)]))
    for build in (tree.build_kd, tree.build_rect):
        assert rows(tree.probe(build(ix, 32), ix, [("le", 0.4), ("ge", 0.8), ("le", 0.3)])) == want


def test_bad_graphs_are_refused(spark):
    nodes = spark.createDataFrame([(0, 0.5), (1, 0.5)], "id long, cpu double")
    for bad in ([(0, 0)], [(0, 1), (1, 0)], [(0, 7)]):
        with pytest.raises(ValueError):
            capacity_graph(nodes, spark.createDataFrame(bad, "src long, dst long"))
    with pytest.raises(ValueError):
        capacity_graph(nodes.unionByName(nodes), spark.createDataFrame([(0, 1)], "src long, dst long"))
    assert capacity_graph(nodes, spark.createDataFrame([(1, 0)], "src long, dst long")).edges.first()[:2] == (0, 1)


def test_one_slice_and_more_slices_than_fragments(spark, small):
    for density in (1, 500):
        ix = cells.build(w.graph(spark, small, "supply"), EDGE, density)
        assert rows(search.probe(ix, [("le", 0.4), ("le", 0.5)])) == rows(search.probe(ix, [("le", 0.4), ("le", 0.5)], "scan"))


def test_densities_share_passes_over_fragments(spark, small, monkeypatch):
    """no index is written for a density, and the counts are those of an index and a batch for each."""
    monkeypatch.setattr(w, "_indexes", {})
    got = rows(w.density_tradeoff(spark, small))
    assert not w._indexes
    want = []
    for density in (2, 5, 15, 25):
        c = search.count_comparisons(w.index(spark, small, "lattice", PATH2, density), w.needs(PATH2)).first()
        want.append((density, c["skip"], c["plain"], update.summary(w.day_events(spark, small, density)).first()["ops"]))
    assert got == want


def test_neighbours_come_from_blocks_of_products(spark, small):
    """no join of all pairs; copies, ties and rounding as in a sort of all pairs."""
    plan = graphs.similar(spark, small).edges._jdf.queryExecution().executedPlan().toString()
    assert "NestedLoop" not in plan and "Cartesian" not in plan
    draw = np.random.default_rng(2)
    e = draw.normal(size=(400, 5))
    e[100:250], e[250:300] = e[7], np.round(e[250:300])
    e[250:300, 0] += 3
    e = [[float(x) for x in v / np.sqrt(v @ v)] for v in e]
    got = rows(nearest(spark.createDataFrame([(i * 3, v) for i, v in enumerate(e)], "id long, e array<double>"), 8))
    far = lambda a, b: -round(sum(x * y for x, y in zip(e[a], e[b], strict=True)), 12)
    want = [(a * 3, b * 3) for a in range(400) for b in sorted((b for b in range(400) if b != a), key=lambda b: (far(a, b), b))[:8]]
    assert got == sorted(want)


def test_neighbours_of_rows_out_of_order():
    """a vector is never its own neighbour, whatever the order of rows and blocks."""
    draw = np.random.default_rng(3)
    e = draw.normal(size=(2500, 4))
    e /= np.sqrt((e * e).sum(axis=1))[:, None]
    ids = draw.permutation(2500) * 5
    a, b, dot = closest(ids[:50], e[:50], ids, e, 3)
    for i in range(50):
        every = sum(e[i, j] * e[:, j] for j in range(4))
        want = sorted((-x, y) for x, y in zip(every, ids, strict=True) if y != ids[i])[:3]
        assert sorted((-x, y) for x, y in zip(dot[a == ids[i]], b[a == ids[i]], strict=True))[:3] == want


@pytest.mark.parametrize("n", [1, 7, 90])
def test_lattice_of_a_size_that_is_not_listed(spark, n):
    """Edges join the ids whose digits differ in one place, also under radices that the SQL twins don't list."""
    dims = graphs.radices(n)
    assert n not in graphs.RADICES and np.prod(dims) == n

    def digits(i):
        out = []
        for r in dims:
            i, x = divmod(i, r)
            out.append(x)
        return out

    want = [(a, b) for a in range(n) for b in range(a + 1, n) if sum(x != y for x, y in zip(digits(a), digits(b), strict=True)) == 1]
    assert rows(graphs.lattice_edges(spark.range(n), dims)) == sorted(want)
