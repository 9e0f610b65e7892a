"""Registered queries over the given tables and their SQL twins."""

from __future__ import annotations

from collections.abc import Callable, Iterator, Mapping
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import graphs, oracle
from .baselines import backtrack, scan, tree
from .graphs import CapacityGraph
from .operators import cells, densities, joins, match, mine, search, update
from .operators.cells import CellIndex
from .plans import analytic, canon
from .plans.canon import EDGE, NAMES, PATH2, PATH3, STAR3, TRIANGLE, Shape
from .plans.decompose import RequestFragment, request_fragments
from .plans.model import OPS, RequestGraph
from .sources.storage import durable

Query = Callable[[SparkSession, str], DataFrame]
#: Indexed shapes: all of up to two edges, and the triangle, which joins of smaller ones find late.
SHAPES = (EDGE, PATH2, TRIANGLE)
DENSITY = 5


@dataclass(frozen=True)
class Request:
    graph: str
    request: RequestGraph


def _even(edges: str, value: float, label: str = "cpu", **other: float) -> RequestGraph:
    nodes = sorted({c for e in edges.split() for c in e})
    return RequestGraph.of({v: other.get(v, value) for v in nodes}, edges, label)


#: The request graphs of the matching workload: edges and least capacities.
REQUESTS = {
    "edge": Request("lattice", RequestGraph.of({"a": 0.3, "b": 0.6}, "ab")),
    "path2": Request("lattice", RequestGraph.of({"a": 0.2, "b": 0.7, "c": 0.5}, "ca cb")),
    "triangle": Request("lattice", RequestGraph.of({"a": 0.3, "b": 0.5, "c": 0.7}, "ab bc ca")),
    "star3": Request("lattice", RequestGraph.of({"a": 0.6, "b": 0.8, "c": 0.8, "d": 0.9}, "ab ac ad")),
    "path3": Request("lattice", _even("ab bc cd", 0.75)),
    "cycle4": Request("lattice", _even("ab bc cd da", 0.7)),
    "tailtri": Request("lattice", _even("ab bc ca ad", 0.6, d=0.8)),
    "path4": Request("lattice", _even("ab bc cd de", 0.8)),
    "path5": Request("lattice", _even("ab bc cd de ef", 0.85)),
    "cycle5": Request("lattice", _even("ab bc cd de ea", 0.7)),
    "diamond": Request("lattice", _even("ab bc ca bd cd", 0.6)),
    "bowtie": Request("lattice", _even("ab bc ca cd ce de", 0.7)),
    "k4": Request("lattice", _even("ab ac ad bc bd cd", 0.5)),
    "size7_k4tail": Request("lattice", _even("ab ac ad bc bd cd de", 0.5, e=0.8)),
    "size6_squaretail": Request("lattice", _even("ab bc cd da ce ef", 0.75)),
    "size10": Request("lattice", _even("ab bc cd de ef fa ag bh ci dj", 0.95)),
    "single_node": Request("lattice", RequestGraph.of({"a": 0.9})),
    "no_result": Request("lattice", _even("ab bc cd", 1.000001)),
    "supply_star3": Request("supply", _even("ab ac ad", 0.6, a=0.5, d=0.8)),
    "supply_cycle4": Request("supply", _even("ab bc cd da", 0.2)),
    "supply_path3": Request("supply", _even("ab bc cd", 0.6)),
    "basket_triangle": Request("basket", _even("ab bc ca", 0.3)),
    "basket_path3": Request("basket", _even("ab bc cd", 0.7)),
    "edge_labels": Request("basket", RequestGraph.of({"a": 0.5, "b": 0.5, "c": 0.5}, "ab bc", edge_needs={("a", "b"): 0.9, ("b", "c"): 0.95})),
    "clickpair_cycle4": Request("clickpair", _even("ab bc cd da", 0.95, "mem")),
    "similar_triangle": Request("similar", _even("ab bc ca", 0.3)),
    "tree_star2": Request("rack_tree", RequestGraph.of({"a": 1.0, "b": 0.5, "c": 0.8}, "ab ac")),
    "weblink_path2": Request("weblink", RequestGraph.of({"a": 0.3, "b": 0.12, "c": 0.14}, "ab ac")),
    "chat_path2": Request("chat", RequestGraph.of({"a": 0.3, "b": 0.2, "c": 0.2}, "ab ac")),
    "doctopic_edge": Request("doctopic", RequestGraph.of({"a": 1.0, "b": ("eq", 0.0)}, "ab")),
    "two_labels": Request("lattice_mem", RequestGraph.of({v: {"cpu": 0.6, "mem": 0.9} for v in "abc"}, "ab bc")),
    "account_service": Request(
        "lattice_mem",
        RequestGraph.of({"a": {"cpu": 0.5, "mem": 0.8}, "d": {"cpu": 0.8, "mem": 0.9}, "u": {"cpu": 0.7}, "w": {"mem": 0.95}}, "wa ad au du"),
    ),
}
for _op in OPS:
    REQUESTS[f"op_{_op}"] = Request("lattice", RequestGraph.of({"a": (_op, 0.5), "b": ("le", 0.9)}, "ab"))

_graphs: dict[tuple, CapacityGraph] = {}
_indexes: dict[tuple, CellIndex] = {}


def graph(spark: SparkSession, sf_dir: str, name: str) -> CapacityGraph:
    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key not in _graphs:
        _graphs[key] = graphs.lattice(spark, sf_dir, mem=True) if name == "lattice_mem" else graphs.GRAPHS[name](spark, sf_dir)
    return _graphs[key]


def index(spark: SparkSession, sf_dir: str, name: str, shape: Shape, density: int = DENSITY, method: str = "exact") -> CellIndex:
    """The stored index of a graph and shape: mined and built when first asked for, then read."""
    key = (spark.sparkContext.applicationId, sf_dir, name, shape, density, method)
    if key not in _indexes:
        _indexes[key] = cells.build(graph(spark, sf_dir, name), shape, density, method).stored()
    return _indexes[key]


_trees: dict[tuple, tuple[DataFrame, DataFrame]] = {}


def stored_tree(spark: SparkSession, sf_dir: str, name: str, shape: Shape, kind: str, density: int = DENSITY) -> tuple[DataFrame, DataFrame]:
    """(rows with their leaf, boxes) of a tree baseline, built when first asked for, then read."""
    key = (spark.sparkContext.applicationId, sf_dir, name, shape, kind, density)
    if key not in _trees:
        ix = index(spark, sf_dir, name, shape, density)
        rows = durable((tree.build_kd if kind == "kd" else tree.build_rect)(ix), "tree")
        _trees[key] = rows, durable(tree.boxes(rows, ix.d), "boxes")
    return _trees[key]


def tree_probe(kind: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        rows, box = stored_tree(spark, sf_dir, "lattice", PATH2, kind)
        return tree.probe(rows, index(spark, sf_dir, "lattice", PATH2), needs(PATH2), box)

    return run


class Indexes(Mapping):
    """Indexes of a graph by shape, each opened when it is first needed."""

    def __init__(self, spark: SparkSession, sf_dir: str, name: str, shapes=SHAPES, density: int = DENSITY):
        self._args, self._shapes, self._density = (spark, sf_dir, name), tuple(shapes), density

    def __getitem__(self, shape: Shape) -> CellIndex:
        if shape not in self._shapes:
            raise KeyError(shape)
        return index(*self._args, shape, self._density)

    def __iter__(self) -> Iterator[Shape]:
        return iter(self._shapes)

    def __len__(self) -> int:
        return len(self._shapes)


def matching(name: str, shapes=SHAPES, density: int = DENSITY, **options) -> Query:
    q = REQUESTS[name]

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return match.match(Indexes(spark, sf_dir, q.graph, shapes, density), q.request, g=graph(spark, sf_dir, q.graph), **options)

    return run


def _all(name: str) -> str:
    q = REQUESTS[name]
    return f"{oracle.match(q.graph, q.request)} SELECT * FROM m"


def _first(name: str, r: int) -> str:
    cols = ", ".join(REQUESTS[name].request.nodes)
    return f"{_all(name)} ORDER BY {cols} LIMIT {r}"


def _distinct(name: str) -> str:
    q = REQUESTS[name].request
    key = "list_sort([" + ", ".join(f"{{'a': least({u}, {v}), 'b': greatest({u}, {v})}}" for u, v in q.edges) + "])"
    low = ", ".join(f"{v}" for v in q.nodes)
    ranked = f"k AS (SELECT *, row_number() OVER (PARTITION BY {key} ORDER BY {low}) AS rn FROM m)"
    return f"{oracle.match(REQUESTS[name].graph, q, ranked)} SELECT {low} FROM k WHERE rn = 1"


#: Needs along the positions of each shape for the probe queries.
PROBES = {EDGE: (0.3, 0.6), PATH2: (0.5, 0.2, 0.7), TRIANGLE: (0.3, 0.5, 0.7), STAR3: (0.6, 0.8, 0.8, 0.9), PATH3: (0.6, 0.7, 0.7, 0.6)}


def needs(shape: Shape) -> list[tuple[str, float]]:
    return [("le", v) for v in PROBES[shape]]


def _queries() -> tuple[dict[str, Query], dict[str, str]]:
    q: dict[str, Query] = {}
    sql: dict[str, str] = {}

    # Graphs.
    for name in graphs.GRAPHS:
        cols = ["src", "dst"]
        q[f"graph_{name}_edges"] = lambda s, d, name=name: graph(s, d, name).edges.select(*cols)
        sql[f"graph_{name}_edges"] = f"WITH {oracle.GRAPH[name]} SELECT src, dst FROM e"
    # Sizes of the sweep are thirds of the customers: 5,000, 10,000 and 15,000 at sf0.1.
    q["graph_lattice_cut_edges"] = lambda s, d: graphs.lattice(s, d, least=graph(s, d, "lattice").nodes.count() * 2 // 3).edges
    sql["graph_lattice_cut_edges"] = f"WITH {oracle.GRAPH['lattice']} SELECT src, dst FROM e WHERE greatest(src, dst) < (SELECT count(*) * 2 // 3 FROM customer)"

    # Mining.
    for shape, name in NAMES.items():
        q[f"mine_{name}"] = lambda s, d, shape=shape: mine.fragments(graph(s, d, "supply"), shape)
        sql[f"mine_{name}"] = f"{oracle.fragments('supply', shape)} SELECT * FROM f"
    q["mine_triangle_basket"] = lambda s, d: mine.fragments(graph(s, d, "basket"), TRIANGLE)
    sql["mine_triangle_basket"] = f"{oracle.fragments('basket', TRIANGLE)} SELECT * FROM f"
    q["mine_path2_salted"] = lambda s, d: mine.fragments(graph(s, d, "supply"), PATH2, salt=8)
    sql["mine_path2_salted"] = sql["mine_path2"]
    q["mine_path2_oriented"] = lambda s, d: mine.fragments(graph(s, d, "supply"), PATH2, orientation="all")
    sql["mine_path2_oriented"] = f"{oracle.fragments('supply', PATH2)} SELECT * FROM r"
    q["fragments_per_shape"] = lambda s, d: mine.support(graph(s, d, "lattice"), SHAPES)
    sql["fragments_per_shape"] = " UNION ALL ".join(f"SELECT '{x.code}' AS code, count(*) AS n FROM ({oracle.fragments('lattice', x)} SELECT * FROM f)" for x in SHAPES)
    q["shape_support"] = lambda s, d: mine.support(graph(s, d, "basket"), SHAPES).where("n >= 1000")
    sql["shape_support"] = f"SELECT * FROM ({sql['fragments_per_shape'].replace(oracle.GRAPH['lattice'], oracle.GRAPH['basket'])}) WHERE n >= 1000"
    q["shape_counts"] = shape_counts
    # Connected graphs by number of edges, a public integer sequence.
    sql["shape_counts"] = "SELECT n_edges::INT AS n_edges, shapes::BIGINT AS shapes FROM (VALUES (1, 1), (2, 1), (3, 3), (4, 5), (5, 12), (6, 30), (7, 79)) c(n_edges, shapes)"
    q["shape_catalog"] = lambda s, d: s.createDataFrame([(i, x.code, x.n_nodes, x.n_edges, x.n_aut) for i, x in enumerate(canon.shapes(5), 1)], "shape_id int, code string, n_nodes int, n_edges int, n_aut int")
    q["label_tuples_path2"] = lambda s, d: mine.with_labels(mine.fragments(graph(s, d, "supply"), PATH2), PATH2, graph(s, d, "supply"))
    sql["label_tuples_path2"] = f"{oracle.labelled('supply', PATH2)} SELECT * FROM t"
    q["node_postings"] = lambda s, d: mine.node_postings(mine.fragments(graph(s, d, "supply"), PATH2), PATH2)
    sql["node_postings"] = f"{oracle.fragments('supply', PATH2)} SELECT n1 AS id, 1 AS pos, n1, n2, n3 FROM f UNION ALL SELECT n2, 2, n1, n2, n3 FROM f UNION ALL SELECT n3, 3, n1, n2, n3 FROM f"

    # Grid.
    q["cuts_exact_l5"] = lambda s, d: cells.cuts(index(s, d, "lattice", PATH2).table, 3, 5)
    sql["cuts_exact_l5"] = f"{oracle.gridded('lattice', PATH2, 5)} SELECT * FROM cuts"
    q["cuts_exact_ties"] = lambda s, d: cells.cuts(index(s, d, "basket", EDGE).table, 2, 7)
    sql["cuts_exact_ties"] = f"{oracle.gridded('basket', EDGE, 7)} SELECT * FROM cuts"
    q["cuts_approx"] = lambda s, d: cells.cuts(index(s, d, "lattice", PATH2).table, 3, 25, "approx")
    q["cuts_uniform"] = lambda s, d: cells.cuts(index(s, d, "lattice", PATH2).table, 3, 5, "uniform")
    sql["cuts_uniform"] = "SELECT dim::INT AS dim, j::INT AS j, j / 5.0::DOUBLE AS cut FROM (SELECT unnest(range(1, 4)) AS dim), (SELECT unnest(range(1, 5)) AS j)"
    grid = lambda name, shape, density=DENSITY: f"{oracle.gridded(name, shape, density)} "
    q["cell_assign_path2"] = lambda s, d: index(s, d, "supply", PATH2).table.select("n1", "n2", "n3", "b1", "b2", "b3", "cell")
    sql["cell_assign_path2"] = grid("supply", PATH2) + "SELECT n1, n2, n3, b1, b2, b3, cell FROM c"
    q["cells_mixed_density"] = lambda s, d: cells.build(graph(s, d, "supply"), EDGE, {1: 5, 2: 25}).directory()
    mixed = oracle.gridded("supply", EDGE, 5) + ", r2 AS (SELECT dim, x, rn, cnt FROM ranked WHERE dim = 2), cuts2 AS (SELECT x AS cut FROM r2 JOIN (SELECT unnest(range(1, 25)) AS j) ON rn = (j * cnt + 24) // 25), k AS (SELECT b1, len(list_filter((SELECT list(cut) FROM cuts2), lambda q: q <= x2))::SMALLINT AS b2 FROM c) "
    sql["cells_mixed_density"] = mixed + "SELECT b1, b2, b1::BIGINT + b2::BIGINT * 5 AS cell, count(*) AS n FROM k GROUP BY ALL"
    q["cell_directory"] = lambda s, d: index(s, d, "lattice", PATH2).directory()
    sql["cell_directory"] = grid("lattice", PATH2) + "SELECT b1, b2, b3, cell, count(*) AS n FROM c GROUP BY ALL"
    for shape in (EDGE, PATH2, TRIANGLE):
        name = NAMES[shape]
        q[f"cell_histogram_{name}"] = lambda s, d, shape=shape: index(s, d, "lattice", shape).directory().groupBy("n").agg(F.count("*").alias("cells"))
        sql[f"cell_histogram_{name}"] = grid("lattice", shape) + "SELECT n, count(*) AS cells FROM (SELECT cell, count(*) AS n FROM c GROUP BY cell) GROUP BY n"
    q["cell_skew"] = lambda s, d: update.cell_skew(index(s, d, "lattice", PATH2))
    sql["cell_skew"] = grid("lattice", PATH2) + "SELECT max(n) AS largest, sum(n)::BIGINT AS fragments, count(*) AS cells, max(n) * 125 / sum(n)::DOUBLE AS skew FROM (SELECT cell, count(*) AS n FROM c GROUP BY cell)"

    # Search: regions, probes under every check, counters.
    q["regions_path2"] = lambda s, d: search.classify(index(s, d, "lattice", PATH2), needs(PATH2)).select("cell", "region", "n_ties", "n")
    nd = needs(PATH2)
    region_sql = f"{grid('lattice', PATH2).rstrip()}, {oracle.digits_of(nd)} SELECT cell, {oracle.regions(nd)} AS region, {oracle.tied(nd)} AS n_ties, count(*) AS n FROM c, q GROUP BY ALL"
    sql["regions_path2"] = region_sql
    for shape, name in NAMES.items():
        source = "supply" if shape in (STAR3, PATH3) else "lattice"
        want = f"{oracle.labelled(source, shape)} SELECT {', '.join(f'n{i + 1}' for i in range(shape.n_nodes))} FROM t WHERE {oracle.where_needs(needs(shape))}"
        for check in ("skip", "plain"):
            key = f"probe_{name}" if check == "skip" else f"probe_plain_{name}"
            q[key] = lambda s, d, shape=shape, check=check, source=source: search.probe(index(s, d, source, shape), needs(shape), check)
            sql[key] = want
        q[f"scan_probe_{name}"] = lambda s, d, shape=shape, source=source: scan.probe(index(s, d, source, shape).table.select(*mine.positions(shape)), shape, graph(s, d, source), needs(shape))
        sql[f"scan_probe_{name}"] = want
    tree_want = sql["probe_path2"]
    q["tree_kd_probe"], q["tree_rect_probe"] = tree_probe("kd"), tree_probe("rect")
    sql["tree_kd_probe"] = sql["tree_rect_probe"] = tree_want
    q["tree_leaf_boxes"] = lambda s, d: tree.boxes(tree.build_rect(index(s, d, "supply", EDGE)), 2)
    boxes_sql = (
        oracle.labelled("supply", EDGE)
        + ", z AS (SELECT greatest(1, round(sqrt(count(*) / 64.0))::BIGINT) AS slabs, count(*) AS cnt FROM t), rk AS (SELECT x1, row_number() OVER (ORDER BY x1) AS rn FROM t), "
        "ct AS (SELECT x1 AS cut FROM rk, z, (SELECT unnest(range(1, 10000)) AS j) WHERE j < slabs AND rn = (j * cnt + slabs - 1) // slabs), "
        "sl AS (SELECT *, len(list_filter((SELECT coalesce(list(cut), []) FROM ct), lambda q: q <= x1)) AS slab FROM t), "
        "rn AS (SELECT *, (row_number() OVER (PARTITION BY slab ORDER BY x2, n1, n2) - 1) // 64 AS run FROM sl) "
        "SELECT concat_ws('/', slab, run) AS leaf, count(*) AS n, min(x1) AS lo1, max(x1) AS hi1, min(x2) AS lo2, max(x2) AS hi2 FROM rn GROUP BY slab, run"
    )
    sql["tree_leaf_boxes"] = boxes_sql
    for op in OPS:
        q[f"probe_op_{op}"] = lambda s, d, op=op: search.probe(index(s, d, "supply", EDGE), [("le", 0.2), (op, 0.5)])
        sql[f"probe_op_{op}"] = f"{oracle.labelled('supply', EDGE)} SELECT n1, n2 FROM t WHERE {oracle.where_needs([('le', 0.2), (op, 0.5)])}"
    for density in (5, 15, 25):
        q[f"cmp_counts_l{density}"] = lambda s, d, density=density: search.count_comparisons(index(s, d, "lattice", PATH2, density), needs(PATH2))
        reg = f"{oracle.gridded('lattice', PATH2, density)}, {oracle.digits_of(nd)}, k AS (SELECT {oracle.regions(nd)} AS region, {oracle.tied(nd)} AS n_ties FROM c, q) "
        counts = "3 * count(*) AS scan, 3 * count(*) FILTER (WHERE region = 3) AS plain, coalesce(sum(n_ties) FILTER (WHERE region = 3), 0)::BIGINT AS skip, count(*) FILTER (WHERE region = 2) AS n_full, count(*) FILTER (WHERE region = 3) AS n_partial"
        sql[f"cmp_counts_l{density}"] = f"{reg} SELECT {counts} FROM k"
        q[f"cmp_ratio_l{density}"] = lambda s, d, density=density: search.count_comparisons(index(s, d, "lattice", PATH2, density), needs(PATH2)).select(F.round(F.col("skip") / F.col("plain"), 9).alias("to_plain"), F.round(F.col("skip") / F.col("scan"), 9).alias("to_scan"))
        sql[f"cmp_ratio_l{density}"] = f"{reg} SELECT round(skip / plain, 9) AS to_plain, round(skip / scan, 9) AS to_scan FROM (SELECT {counts} FROM k)"
    q["density_tradeoff"] = density_tradeoff
    sql["density_tradeoff"] = _density_sql()
    q["candidates_sizes"] = candidates_sizes
    sql["candidates_sizes"] = _sizes_sql()
    q["candidates_bounds"] = candidates_bounds
    sql["candidates_bounds"] = _bounds_sql()
    q["candidates_top3"] = candidates_top
    sql["candidates_top3"] = _top_sql()
    q["cover_cost"] = cover_cost
    sql["cover_cost"] = "SELECT round(sum(ln(n)), 6) AS cost FROM (" + _sizes_sql() + ") WHERE fragment IN ('ab_ad', 'ac_bc')"
    q["probe_batch_100"] = probe_batch
    sql["probe_batch_100"] = f"{oracle.labelled('lattice', EDGE)} SELECT i AS frag, n1, n2 FROM t JOIN (SELECT unnest(range(100)) AS i) ON x1 >= (i * 37 % 100) / 100.0::DOUBLE AND x2 >= (i * 61 % 100) / 100.0::DOUBLE"
    q["analytic_costs"] = analytic_costs
    sql["analytic_costs"] = _analytic_sql()

    # Matching.
    for name in REQUESTS:
        q[f"match_{name}"] = matching(name)
        sql[f"match_{name}"] = _all(name)
    q["match_induced_path3"] = lambda s, d: match.match(Indexes(s, d, "lattice"), REQUESTS["path3"].request, g=graph(s, d, "lattice"), induced=True)
    sql["match_induced_path3"] = f"{_all('path3')} WHERE NOT EXISTS (SELECT 1 FROM b WHERE (u = a AND v = c) OR (u = a AND v = d) OR (u = b AND v = d))".replace("(u = b AND", "(u = m.b AND")
    q["match_unindexed_mem"] = lambda s, d: match.match(Indexes(s, d, "lattice"), REQUESTS["two_labels"].request, g=graph(s, d, "lattice_mem"))
    sql["match_unindexed_mem"] = _all("two_labels")
    q["match_many_operators"] = match_many_operators
    sql["match_many_operators"] = _many_sql(MANY_OPS)
    for r in (5, 10, 100):
        q[f"match_r{r}"] = matching("path3", r=r)
        sql[f"match_r{r}"] = _first("path3", r)
    for name in ("cycle4", "k4", "cycle5"):
        q[f"match_distinct_{name}"] = matching(name, distinct=True)
        sql[f"match_distinct_{name}"] = _distinct(name)
    for cover in ("exact", "everything", "edges_only", "random"):
        q[f"cover_{cover}_tailtri"] = matching("tailtri", cover=cover)
        sql[f"cover_{cover}_tailtri"] = _all("tailtri")
    for key, options in {"estimated": {"estimate": True}, "reduced": {"reduce": True}, "plain_cells": {"check": "plain"}, "scanned": {"check": "scan"}, "joined": {"direct": False}}.items():
        name = "triangle" if key == "joined" else "cycle4"
        q[f"match_{name}_{key}"] = matching(name, **options)
        sql[f"match_{name}_{key}"] = _all(name)
    q["match_star3_direct"] = matching("supply_star3", shapes=(*SHAPES, STAR3, PATH3))
    sql["match_star3_direct"] = _all("supply_star3")
    q["match_l25_diamond"] = matching("diamond", density=25)
    sql["match_l25_diamond"] = _all("diamond")
    q["plain_join_path3"] = plain_join
    sql["plain_join_path3"] = _all("supply_path3")
    for name in ("triangle", "star3", "cycle4", "diamond", "k4", "supply_cycle4", "edge_labels"):
        q[f"bt_{name}"] = lambda s, d, name=name: backtrack.levelwise(graph(s, d, REQUESTS[name].graph), REQUESTS[name].request)
        sql[f"bt_{name}"] = _all(name)
    q["bt_dfs_triangle"] = lambda s, d: backtrack.dfs(graph(s, d, "lattice"), REQUESTS["triangle"].request)
    sql["bt_dfs_triangle"] = _all("triangle")
    q["check_mapping"] = check_mapping
    sql["check_mapping"] = f"{oracle.match('lattice', REQUESTS['triangle'].request)}, cand AS (SELECT e.src AS a, e.dst AS b, e.src + 1 AS c FROM e) SELECT cand.a, cand.b, cand.c, m.a IS NOT NULL AS ok FROM cand LEFT JOIN m USING (a, b, c)"
    q["match_many_r5"] = match_many
    sql["match_many_r5"] = _many_sql()
    q["match_ranked_slack"] = ranked
    tri = REQUESTS["triangle"].request
    sql["match_ranked_slack"] = (
        f"{oracle.match('lattice', tri)}, s AS (SELECT m.*, round(least(x.cpu - 0.3::DOUBLE, y.cpu - 0.5::DOUBLE, z.cpu - 0.7::DOUBLE), 9) AS min_slack FROM m JOIN n x ON x.id = a JOIN n y ON y.id = b JOIN n z ON z.id = c) "
        "SELECT *, row_number() OVER (ORDER BY min_slack DESC, a, b, c)::INT AS place FROM s ORDER BY min_slack DESC, a, b, c LIMIT 50"
    )
    q["match_as_map"] = lambda s, d: matching("edge")(s, d).select(F.to_json(F.map_from_arrays(F.array(F.lit("a"), F.lit("b")), F.array("a", "b"))).alias("mapping"))
    sql["match_as_map"] = f"{oracle.match('lattice', REQUESTS['edge'].request)} SELECT '{{\"a\":' || a || ',\"b\":' || b || '}}' AS mapping FROM m"
    q["match_star10_r100"] = lambda s, d: star10_least(Indexes(s, d, "lattice"), 100)
    sql["match_star10_r100"] = _star10_sql(100)

    # Updates.
    for density in (2, 5, 15, 25):
        q[f"update_summary_l{density}"] = lambda s, d, density=density: update.summary(day_events(s, d, density))
        sql[f"update_summary_l{density}"] = _update_sql(density) + "SELECT count(*) AS n_updates, count(*) FILTER (WHERE old_cell = new_cell) AS n_stay, count(*) FILTER (WHERE old_cell <> new_cell) AS n_move, 2 * count(*) FILTER (WHERE old_cell <> new_cell) AS ops FROM h"
    q["update_events_day1"] = lambda s, d: day_events(s, d, 5)
    sql["update_events_day1"] = _update_sql(5) + "SELECT n1, n2, n3, old_cell, new_cell, CASE WHEN old_cell = new_cell THEN 'stay' ELSE 'move' END AS event FROM h"
    q["update_touched_fragments"] = lambda s, d: day_events(s, d, 5).select("n1", "n2", "n3")
    sql["update_touched_fragments"] = _update_sql(5) + "SELECT n1, n2, n3 FROM h"
    q["update_edge_events"] = edge_events
    sql["update_edge_events"] = _edge_update_sql()
    q["update_postings_touched"] = postings_touched
    sql["update_postings_touched"] = sql["update_touched_fragments"].replace(DAY[0], MORNING[0]).replace(DAY[1], MORNING[1])
    q["update_directory"] = lambda s, d: update.apply(memory_index(s, d, 5), day_batch(s, d), "mem", "delta").index.directory()
    sql["update_directory"] = _update_sql(5) + ", v AS (SELECT n1, n2, n3, new_cell FROM h), a AS (SELECT coalesce(new_cell, cell) AS cell FROM c LEFT JOIN v USING (n1, n2, n3)) SELECT (cell % 5)::SMALLINT AS b1, (cell // 5 % 5)::SMALLINT AS b2, (cell // 25)::SMALLINT AS b3, cell, count(*) AS n FROM a GROUP BY cell"
    q["tree_after_day1"] = tree_after_day
    sql["tree_after_day1"] = _after_sql()
    for strategy in ("rewrite", "delta", "late_label"):
        q[f"match_after_day1_{strategy}"] = lambda s, d, strategy=strategy: after_day(s, d, strategy)
        sql[f"match_after_day1_{strategy}"] = _after_sql()
    return q, sql


STAR10 = RequestGraph.of({c: 0.3 for c in "abcdefghijk"}, [("a", c) for c in "bcdefghijk"])


def star10_sets(indexes: Mapping[Shape, CellIndex]) -> dict[RequestFragment, DataFrame]:
    """Candidates of two-edge fragments around the hub that cover the 10-star, in join order. Those joined first keep only
    hubs with enough able neighbours: all leaves need the same, so q of them make q (q - 1) pairs."""
    parts = [f for f in request_fragments(STAR10, SHAPES) if f.name in {"ab_ac", "ad_ae", "af_ag", "ah_ai", "aj_ak"}]
    sets = {f: search.candidates(indexes[PATH2], STAR10, f) for f in parts}
    n, first = len(STAR10.edges), sets[parts[0]]
    able = first.groupBy("a").agg(F.count("*").alias("pairs")).where(F.col("pairs") >= n * (n - 1)).select("a")
    return {**sets, parts[0]: first.join(able, "a", "left_semi")}


def star10_rows(indexes: Mapping[Shape, CellIndex]) -> Callable[[Column], DataFrame]:
    """Mappings of the 10-star whose hub meets a condition, as joins (lazy). A hub with q able neighbours has q! / (q - 10)!."""
    sets = star10_sets(indexes)
    return lambda hub: joins.execute(list(sets), {f: rows.where(hub) for f, rows in sets.items()})


def star10_least(indexes: Mapping[Shape, CellIndex], r: int) -> DataFrame:
    """The r least mappings of the 10-star by ids."""
    sets = star10_sets(indexes)
    return match.least_r(list(sets), sets, STAR10, r)


def _star10_sql(r: int) -> str:
    """Leaf by leaf, the r least so far: hubs have enough able neighbours, all good for any leaf, so each start can be
    finished, and the r least mappings begin with the r least starts."""
    hub, *leaves = STAR10.nodes
    need = f"CAST({STAR10.need(hub, 'cpu')[1]!r} AS DOUBLE)"
    ctes = [
        oracle.GRAPH["lattice"],
        oracle.BOTH,
        f"d AS (SELECT b.u, b.v FROM b JOIN n x ON x.id = b.u JOIN n y ON y.id = b.v WHERE x.cpu >= {need} AND y.cpu >= {need})",
        f"s0 AS (SELECT u AS {hub} FROM d GROUP BY u HAVING count(DISTINCT v) >= {len(leaves)} ORDER BY u LIMIT {r})",
    ]
    for k, leaf in enumerate(leaves):
        seen = STAR10.nodes[: k + 1]
        differ = " AND ".join(f"d.v <> {c}" for c in seen)
        ctes.append(f"s{k + 1} AS (SELECT {', '.join(seen)}, d.v AS {leaf} FROM s{k} JOIN d ON d.u = {hub} WHERE {differ} ORDER BY {', '.join(seen)}, {leaf} LIMIT {r})")
    return f"WITH {', '.join(ctes)} SELECT {', '.join(STAR10.nodes)} FROM s{len(leaves)} ORDER BY {', '.join(STAR10.nodes)}"


def density_tradeoff(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Comparisons of a probe and list operations of a batch, by density; both labels share the mined positions."""
    g, old = graph(spark, sf_dir, "lattice"), memory_graph(spark, sf_dir)
    old = CapacityGraph(durable(old.nodes, "memory"), old.edges, old.node_labels)
    frags, d = mine.fragments(g, PATH2), PATH2.n_nodes
    places = durable(mine.position_counts(frags, PATH2), "positions")
    cuts = lambda x: densities.cut_lists(places, d, x.nodes, *x.node_labels, (2, 5, 15, 25))
    compared = densities.comparisons(densities.indexes(frags, PATH2, g, cuts(g)), needs(PATH2))
    moved = densities.moves(frags, PATH2, old, cuts(old), update.newest(day_batch(spark, sf_dir)))
    return compared.join(moved, "density").select("density", "skip", "plain", "ops")


def _density_sql() -> str:
    parts, nd = [], needs(PATH2)
    for density in (2, 5, 15, 25):
        skip = f"{oracle.gridded('lattice', PATH2, density)}, {oracle.digits_of(nd)}, k AS (SELECT {oracle.regions(nd)} AS region, {oracle.tied(nd)} AS n_ties FROM c, q) SELECT coalesce(sum(n_ties) FILTER (WHERE region = 3), 0)::BIGINT AS skip, 3 * count(*) FILTER (WHERE region = 3) AS plain FROM k"
        ops = _update_sql(density) + "SELECT 2 * count(*) FILTER (WHERE old_cell <> new_cell) AS ops FROM h"
        parts.append(f"SELECT {density} AS density, skip, plain, ops FROM ({skip}), ({ops})")
    return " UNION ALL ".join(parts)


def candidates_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    q, ix = REQUESTS["tailtri"].request, Indexes(spark, sf_dir, "lattice")
    found = search.sizes(ix, q, match.request_fragments(q, ix))
    return spark.createDataFrame(sorted((f.name, n) for f, n in found.items()), "fragment string, n bigint")


def _sizes_sql() -> str:
    q, parts = REQUESTS["tailtri"].request, []
    for f in match.request_fragments(q, SHAPES):
        sub = RequestGraph.of({v: q.need(v, "cpu")[1] for v in f.nodes}, list(f.edges))
        parts.append(f"SELECT '{f.name}' AS fragment, count(*) AS n FROM ({oracle.match('lattice', sub)} SELECT * FROM m)")
    return " UNION ALL ".join(parts)


def candidates_bounds(spark: SparkSession, sf_dir: str) -> DataFrame:
    q, ix, out = REQUESTS["tailtri"].request, Indexes(spark, sf_dir, "lattice"), None
    for f in match.request_fragments(q, ix):
        row = search.bounds(ix[f.shape], q, f).select(F.lit(f.name).alias("fragment"), "low", "high")
        out = row if out is None else out.unionByName(row)
    return out


def _bounds_sql() -> str:
    """Full cells, and full or partial ones, over all readings of each fragment, brute force over the gridded rows."""
    q, parts = REQUESTS["tailtri"].request, []
    for shape in (EDGE, PATH2, TRIANGLE):
        digits, sums, names = [], [], []
        for k, f in enumerate(x for x in match.request_fragments(q, SHAPES) if x.shape == shape):
            low, high = [], []
            for o, nodes in enumerate(f.orientations()):
                for i, v in enumerate(nodes, 1):
                    digits.append(f"(SELECT count(*) FROM cuts WHERE dim = {i} AND cut <= CAST({q.need(v, 'cpu')[1]!r} AS DOUBLE)) AS q{k}_{o}_{i}")
                each = range(1, len(nodes) + 1)
                low.append("count(*) FILTER (WHERE " + " AND ".join(f"b{i} > q{k}_{o}_{i}" for i in each) + ")")
                high.append("count(*) FILTER (WHERE " + " AND ".join(f"b{i} >= q{k}_{o}_{i}" for i in each) + ")")
            sums.append(f"{' + '.join(low)} AS low{k}, {' + '.join(high)} AS high{k}")
            names.append(f"SELECT '{f.name}' AS fragment, low{k} AS low, high{k} AS high FROM s")
        parts.append(f"SELECT * FROM ({oracle.gridded('lattice', shape, DENSITY)}, q AS (SELECT {', '.join(digits)}), s AS (SELECT {', '.join(sums)} FROM c, q) {' UNION ALL '.join(names)})")
    return " UNION ALL ".join(parts)


TOP = RequestGraph.of({"a": 0.3, "b": 0.6, "c": 0.5}, "ab bc")


def candidates_top(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The three roomiest candidates of each fragment of a path, ids joined by dashes."""
    got = match.top_candidates(Indexes(spark, sf_dir, "lattice"), TOP, graph(spark, sf_dir, "lattice"), 3)
    return got.select("fragment", "place", "spare", F.array_join(F.transform("ids", lambda x: x.cast("string")), "-").alias("ids"))


def _top_sql() -> str:
    parts = []
    for f in match.request_fragments(TOP, SHAPES):
        nodes = sorted(f.nodes)
        sub = RequestGraph.of({v: TOP.need(v, "cpu")[1] for v in nodes}, list(f.edges))
        spare = "least(" + ", ".join(f"n{v}.cpu - {TOP.need(v, 'cpu')[1]!r}::DOUBLE" for v in nodes) + ")"
        joins = " ".join(f"JOIN n n{v} ON n{v}.id = m.{v}" for v in nodes)
        ranked = f"k AS (SELECT concat_ws('-', {', '.join(f'm.{v}' for v in nodes)}) AS ids, round({spare}, 9) AS spare, row_number() OVER (ORDER BY round({spare}, 9) DESC, {', '.join(f'm.{v}' for v in nodes)})::INT AS place FROM m {joins})"
        parts.append(f"SELECT '{f.name}' AS fragment, place, spare, ids FROM ({oracle.match('lattice', sub, ranked)} SELECT * FROM k WHERE place <= 3)")
    return " UNION ALL ".join(parts)


def shape_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Connected shapes by number of edges, as enumerated."""
    rows = [(x.n_edges, x.code) for x in canon.shapes(7)]
    return spark.createDataFrame(rows, "n_edges int, code string").groupBy("n_edges").agg(F.count_distinct("code").alias("shapes"))


def cover_cost(spark: SparkSession, sf_dir: str) -> DataFrame:
    """J of the greedy cover over shapes of up to two edges."""
    stats = match.explain_stats(Indexes(spark, sf_dir, "lattice", (EDGE, PATH2)), REQUESTS["tailtri"].request)
    return spark.createDataFrame([(round(stats["cost"], 6),)], "cost double")


def probe_batch(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = [(i, (i * 37 % 100) / 100.0, (i * 61 % 100) / 100.0) for i in range(100)]
    wanted = spark.createDataFrame(rows, "frag bigint, v1 double, v2 double")
    return search.probe_many(index(spark, sf_dir, "lattice", EDGE), F.broadcast(wanted))


GRID = [(d, density) for d in (2, 3, 4, 7) for density in (5, 10, 15, 25)]


def analytic_costs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The cost model's closed forms per fragment, by dimensions and density."""
    rows = [
        (d, n, *[round(x, 9) for x in (analytic.expected_skip(d, n, 1), analytic.expected_plain(d, n, 1), analytic.expected_scan(d, 1), analytic.ratio_scan(d, n), analytic.ratio_plain(d, n), analytic.expected_ops(d, n), analytic.full_share(d, n), analytic.surviving_share(d, n))])
        for d, n in GRID
    ]
    return spark.createDataFrame(rows, "d int, density int, skip double, plain double, scan double, to_scan double, to_plain double, ops double, full_share double, surviving double")


def _analytic_sql() -> str:
    grid = ", ".join(f"({d}::INT, {n}::INT)" for d, n in GRID)
    lam, up, down = "density::DOUBLE", "(density + 1) / 2.0::DOUBLE", "(density - 1) / 2.0::DOUBLE"
    skip = f"d / pow({lam}, d) * pow({up}, d - 1)"
    plain = f"d / pow({lam}, d) * (pow({up}, d) - pow({down}, d))"
    return (
        f"SELECT d, density, round({skip}, 9) AS skip, round({plain}, 9) AS plain, d::DOUBLE AS scan, round({skip} / d, 9) AS to_scan, round({skip} / ({plain}), 9) AS to_plain, "
        f"round(2 * (1 - pow({lam}, -d)), 9) AS ops, round(pow({down} / density, d), 9) AS full_share, round(pow({up} / density, d), 9) AS surviving FROM (VALUES {grid}) g(d, density)"
    )


def plain_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return match.match(Indexes(spark, sf_dir, "supply"), REQUESTS["supply_path3"].request, join="plain")


def check_mapping(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = graph(spark, sf_dir, "lattice")
    return match.is_compatible(g, REQUESTS["triangle"].request, g.edges.select(F.col("src").alias("a"), F.col("dst").alias("b"), (F.col("src") + 1).alias("c")))


MANY = {i: RequestGraph.of({v: 0.6 + (i * k % 30) / 100 for k, v in ((7, "a"), (11, "b"), (13, "c"))}, "ab bc ca" if i % 2 else "ab bc") for i in range(12)}


def match_many(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = match.match_many(Indexes(spark, sf_dir, "lattice"), MANY, 5)
    return out.select("req_id", "rank", *[F.element_at("mapping", F.lit(v)).alias(v) for v in "abc"])


#: Requests of one structure under operators beside the usual one.
MANY_OPS = {i: RequestGraph.of({"a": ("lt" if i % 2 else "ge", 0.2 + i / 20), "b": ("ne", 0.5), "c": ("gt" if i % 3 else "le", 0.9 - i / 20)}, "ab bc") for i in range(8)}


def match_many_operators(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = match.match_many(Indexes(spark, sf_dir, "lattice"), MANY_OPS, 5)
    return out.select("req_id", "rank", *[F.element_at("mapping", F.lit(v)).alias(v) for v in "abc"])


def _many_sql(requests: Mapping[int, RequestGraph] | None = None) -> str:
    return " UNION ALL ".join(
        f"SELECT {i}::BIGINT AS req_id, rank, a, b, c FROM ({oracle.match('lattice', r, 'k AS (SELECT a, b, c, row_number() OVER (ORDER BY a, b, c)::INT AS rank FROM m)')} SELECT * FROM k WHERE rank <= 5)"
        for i, r in (requests or MANY).items()
    )


def ranked(spark: SparkSession, sf_dir: str) -> DataFrame:
    q = REQUESTS["triangle"]
    return match.rank(matching("triangle")(spark, sf_dir), graph(spark, sf_dir, "lattice"), q.request, 50)


DAY = ("2024-01-11", "2024-01-12")


def memory_graph(spark: SparkSession, sf_dir: str) -> CapacityGraph:
    """The lattice with ``mem`` as of the morning of the update day."""
    base = graphs.lattice(spark, sf_dir)
    old = graphs.label_trace(spark, sf_dir).where(F.col("ts") < F.lit(DAY[0]).cast("timestamp_ntz"))
    return CapacityGraph(graphs.with_memory(base.nodes, old).select("id", "mem"), base.edges, ("mem",))


def day_batch(spark: SparkSession, sf_dir: str, span: tuple[str, str] = DAY) -> DataFrame:
    at = F.col("ts")
    return graphs.label_trace(spark, sf_dir).where((at >= F.lit(span[0]).cast("timestamp_ntz")) & (at < F.lit(span[1]).cast("timestamp_ntz")))


def memory_index(spark: SparkSession, sf_dir: str, density: int) -> CellIndex:
    key = (spark.sparkContext.applicationId, sf_dir, "memory", PATH2, density)
    if key not in _indexes:
        _indexes[key] = cells.build(memory_graph(spark, sf_dir), PATH2, density).stored()
    return _indexes[key]


def day_events(spark: SparkSession, sf_dir: str, density: int) -> DataFrame:
    return update.events(memory_index(spark, sf_dir, density), update.newest(day_batch(spark, sf_dir)), "mem")


MORNING = ("2024-01-11", "2024-01-11 02:00:00")


def postings_touched(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fragments that two hours of updates touch, found through node postings."""
    ix, g = memory_index(spark, sf_dir, 5), memory_graph(spark, sf_dir)
    key = (spark.sparkContext.applicationId, sf_dir, "postings")
    if key not in _postings:
        _postings[key] = update.Postings.store(ix.table.select(*ix.ids), PATH2)
    batch = update.newest(day_batch(spark, sf_dir, MORNING))
    return update.touched(ix, batch, "mem", _postings[key], g).select(*ix.ids)


_postings: dict[tuple, update.Postings] = {}


def edge_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Stays and moves when every basket link whose first part number is even loses a tenth of its bandwidth."""
    g, ix = graph(spark, sf_dir, "basket"), index(spark, sf_dir, "basket", EDGE)
    batch = g.edges.where("src % 2 = 0").select("src", "dst", (F.col("bw") - 0.1).alias("value"), F.lit(0).alias("ts"), F.lit(0).alias("seq"))
    return update.events(ix, update.newest(batch), "bw")


def _edge_update_sql() -> str:
    """The edge's label is the third dimension, after those of its ends."""
    labelled = oracle.labelled("basket", EDGE) + ", t3 AS (SELECT t.*, e.bw AS x3 FROM t JOIN e ON e.src = n1 AND e.dst = n2)"
    melt = " UNION ALL ".join(f"SELECT {i} AS dim, x{i} AS x FROM t3" for i in (1, 2, 3))
    cuts = f"melt AS ({melt}), ranked AS (SELECT dim, x, row_number() OVER (PARTITION BY dim ORDER BY x) AS rn, count(*) OVER (PARTITION BY dim) AS cnt FROM melt), cuts AS (SELECT dim, x AS cut FROM ranked JOIN (SELECT unnest(range(1, 5)) AS j) ON rn = (j * cnt + 4) // 5)"
    lists = "cl AS (SELECT " + ", ".join(f"list(cut) FILTER (WHERE dim = {i}) AS c{i}" for i in (1, 2, 3)) + " FROM cuts)"
    a, b, c = (f"({oracle.digit_sum(f'x{i}', f'c{i}', 5)})::BIGINT" for i in (1, 2, 3))
    new = f"({oracle.digit_sum('(x3 - 0.1::DOUBLE)', 'c3', 5)})::BIGINT"
    return f"{labelled}, {cuts}, {lists}, h AS (SELECT n1, n2, {a} + {b} * 5 + {c} * 25 AS old_cell, {a} + {b} * 5 + {new} * 25 AS new_cell FROM t3, cl WHERE n1 % 2 = 0) SELECT *, CASE WHEN old_cell = new_cell THEN 'stay' ELSE 'move' END AS event FROM h"


def tree_after_day(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The request of the update day through the median tree, after each touched fragment was deleted and inserted."""
    ix = memory_index(spark, sf_dir, 5)
    fresh = durable(update.recelled(ix, update.touched(ix, update.newest(day_batch(spark, sf_dir)), "mem")), "touched")
    rows = tree.median_tree(ix, 256).updated(fresh).rows
    (f,) = match.request_fragments(AFTER, (PATH2,))
    box, parts = durable(tree.boxes(rows, ix.d), "boxes"), None
    for names in f.orientations():
        got = tree.probe(rows, ix, search.needs_of(ix, AFTER, names), box).toDF(*names).select(*AFTER.nodes)
        parts = got if parts is None else parts.unionByName(got)
    return parts


AFTER = RequestGraph.of({"a": 0.9, "b": 0.95, "c": 0.9}, "ca cb", "mem")


def after_day(spark: SparkSession, sf_dir: str, strategy: str) -> DataFrame:
    new = update.apply(memory_index(spark, sf_dir, 5), day_batch(spark, sf_dir), "mem", strategy, memory_graph(spark, sf_dir)).index
    return match.match({PATH2: new}, AFTER)


MEMORY = f"{oracle.LATTICE}, {oracle.TRACE}, old AS (SELECT id, arg_max(value, seq) AS value FROM trace WHERE ts < TIMESTAMP '{DAY[0]}' GROUP BY id), day AS (SELECT id, arg_max(value, seq) AS value FROM trace WHERE ts >= TIMESTAMP '{DAY[0]}' AND ts < TIMESTAMP '{DAY[1]}' GROUP BY id)"
oracle.GRAPH["memory"] = f"{MEMORY}, n AS (SELECT c_custkey AS id, coalesce(value, 1.0) AS mem FROM customer LEFT JOIN old ON id = c_custkey)"
oracle.GRAPH["memory_after"] = f"{MEMORY}, n AS (SELECT c_custkey AS id, coalesce(day.value, old.value, 1.0) AS mem FROM customer LEFT JOIN old ON old.id = c_custkey LEFT JOIN day ON day.id = c_custkey)"


def _update_sql(density: int) -> str:
    digit = ", ".join(f"({oracle.digit_sum(f'y{i}', f'c{i}', density)})::BIGINT AS a{i}" for i in (1, 2, 3))
    return (
        oracle.gridded("memory", PATH2, density, ("mem",))
        + ", y AS (SELECT c.*, coalesce(u1.value, x1) AS y1, coalesce(u2.value, x2) AS y2, coalesce(u3.value, x3) AS y3 FROM c LEFT JOIN day u1 ON u1.id = n1 LEFT JOIN day u2 ON u2.id = n2 LEFT JOIN day u3 ON u3.id = n3 WHERE u1.id IS NOT NULL OR u2.id IS NOT NULL OR u3.id IS NOT NULL), "
        f"w AS (SELECT y.*, {digit} FROM y, cl), h AS (SELECT n1, n2, n3, cell AS old_cell, a1 + a2 * {density} + a3 * {density**2} AS new_cell FROM w) "
    )


def _after_sql() -> str:
    return f"{oracle.match('memory_after', AFTER)} SELECT * FROM m"


_registered = None


def _registry() -> tuple[dict[str, Query], dict[str, str]]:
    global _registered
    if _registered is None:
        from . import ops

        q, sql = _queries()
        _registered = {**q, **ops.queries()}, {**sql, **ops.oracle_sql()}
    return _registered


def queries() -> dict[str, Query]:
    return dict(_registry()[0])


def oracle_sql() -> dict[str, str]:
    return dict(_registry()[1])
