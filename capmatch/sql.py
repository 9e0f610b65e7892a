"""SQL surface: views over a graph and its indexes, and a table function that takes a request as JSON."""

from __future__ import annotations

import json
from collections.abc import Mapping, Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import udtf

from .functions import udfs
from .graphs import CapacityGraph
from .operators import match, search
from .operators.cells import CellIndex
from .plans.canon import Shape, automorphisms
from .plans.decompose import RequestFragment, request_fragments
from .plans.model import SQL_OPS, RequestGraph
from .shipping import ship


def register(spark: SparkSession, g: CapacityGraph, indexes: Mapping[str, CellIndex]) -> None:
    """Views cg_nodes, cg_edges and ix_<shape>."""
    g.nodes.createOrReplaceTempView("cg_nodes")
    g.edges.createOrReplaceTempView("cg_edges")
    for name, ix in indexes.items():
        ix.table.createOrReplaceTempView(f"ix_{name}")


def request_of(text: str) -> RequestGraph:
    """``{"nodes": {"a": 0.5, "b": {"cpu": ["ge", 0.3]}}, "edges": ["ab"] or [["a", "b"]]}``."""
    doc = json.loads(text)
    need = lambda x: {k: need(v) for k, v in x.items()} if isinstance(x, dict) else tuple(x) if isinstance(x, list) else x
    return RequestGraph.of({k: need(v) for k, v in doc["nodes"].items()}, [tuple(e) for e in doc["edges"]])


def match_request(indexes: Mapping[Shape, CellIndex], text: str, r: int | None = None, g: CapacityGraph | None = None) -> DataFrame:
    return match.match(indexes, request_of(text), g=g, r=r)


def probe_sql(index: CellIndex, view: str, needs: search.Needs, names: Sequence[str]) -> str:
    """SQL of a probe over a registered index: digits decide, labels are compared where they tie."""
    where = []
    for i, (need, q) in enumerate(zip(needs, search.digits(index, needs), strict=True), 1):
        if need is not None:
            op, v = need
            opened = {"le": f"b{i} >= {q}", "lt": f"b{i} >= {q}", "ge": f"b{i} <= {q}", "gt": f"b{i} <= {q}", "eq": f"b{i} = {q}", "ne": f"x{i} IS NOT NULL"}[op]
            free = {"le": f"b{i} > {q}", "lt": f"b{i} > {q}", "ge": f"b{i} < {q}", "gt": f"b{i} < {q}", "eq": "false", "ne": f"b{i} <> {q}"}[op]
            where.append(f"{opened} AND ({free} OR x{i} {SQL_OPS[op]} {v!r}D)")
    return f"SELECT {', '.join(f'{c} AS {n}' for c, n in zip(index.ids, names, strict=True))} FROM {view} WHERE {' AND '.join(where) or 'true'}"


def fragment_sql(index: CellIndex, view: str, request: RequestGraph, fragment: RequestFragment) -> str:
    """SQL of a request fragment's candidates: the union of its readings."""
    return " UNION ALL ".join(f"SELECT {', '.join(sorted(fragment.nodes))} FROM ({probe_sql(index, view, search.needs_of(index, request, names), names)})" for names in fragment.orientations())


def register_functions(spark: SparkSession) -> None:
    """Table functions. ``shape_orientations(code)``: the automorphic readings of a shape, one row for each position of
    each. ``request_parts(json, codes)``: the fragments of a request over the shapes with these codes (separated by
    blanks), one row for each position, with the node's least need. Also the scalar ``canon_code(edges)``."""
    ship(spark)

    @udtf(returnType="fragment string, code string, position int, node string, needs string")
    class Parts:
        def eval(self, text: str, codes: str):
            q = request_of(text)
            for f in request_fragments(q, [Shape(c) for c in codes.split()]):
                for i, v in enumerate(f.nodes):
                    yield f.name, f.shape.code, i, v, json.dumps({k: list(n) for k, n in sorted(q.needs.get(v, {}).items())})

    spark.udtf.register("request_parts", Parts)
    spark.udf.register("canon_code", udfs.canon_code(spark))

    @udtf(returnType="reading int, position int, reads int")
    class Orientations:
        def eval(self, code: str):
            for k, p in enumerate(automorphisms(Shape(code))):
                for i, j in enumerate(p):
                    yield k, i, j

    spark.udtf.register("shape_orientations", Orientations)
