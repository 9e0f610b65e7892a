"""SQL twins: graphs, brute-force matching, grids, in the dialect of the checking database."""

from __future__ import annotations

from collections.abc import Sequence

from .graphs import PART_SHIFT, RADICES
from .plans.canon import Shape, automorphisms
from .plans.model import SQL_OPS, RequestGraph


def _lattice_dims() -> str:
    rows = []
    for n, dims in RADICES.items():
        stride = 1
        for radix in dims:
            rows.append(f"({n}, {stride}, {radix})")
            stride *= radix
    return ", ".join(rows)


TRACE = "trace AS (SELECT user_id * 10 + event_id % 10 AS id, 1 - least(value, 500.0::DOUBLE) / 500 AS value, ts, event_id AS seq FROM events)"
LATTICE = (
    f"dims(n, stride, radix) AS (VALUES {_lattice_dims()}), "
    "e AS (SELECT c.c_custkey AS src, c.c_custkey + k.k * d.stride AS dst FROM customer c JOIN dims d ON d.n = (SELECT count(*) FROM customer) "
    "JOIN (SELECT unnest(range(1, 20)) AS k) k ON (c.c_custkey // d.stride) % d.radix + k.k < d.radix)"
)
CPU = "n AS (SELECT c_custkey AS id, (c_acctbal + 1000) / 11000 AS cpu FROM customer)"
GRAPH = {
    "lattice": f"{LATTICE}, {CPU}",
    "lattice_mem": f"{LATTICE}, {TRACE}, last AS (SELECT id, arg_max(value, seq) AS value FROM trace GROUP BY id), "
    "n AS (SELECT c_custkey AS id, (c_acctbal + 1000) / 11000 AS cpu, coalesce(value, 1.0) AS mem FROM customer LEFT JOIN last ON id = c_custkey)",
    "supply": f"e AS (SELECT DISTINCT l_suppkey AS src, l_partkey + {PART_SHIFT} AS dst FROM lineitem WHERE l_quantity >= 49), "
    f"n AS (SELECT s_suppkey AS id, (s_acctbal + 1000) / 11000 AS cpu FROM supplier UNION ALL SELECT p_partkey + {PART_SHIFT}, p_size / 50.0::DOUBLE FROM part)",
    "basket": "li AS (SELECT l_orderkey, l_partkey, l_quantity AS q FROM lineitem WHERE l_quantity >= 40), "
    "e AS (SELECT a.l_partkey AS src, b.l_partkey AS dst, max(least(a.q, b.q)) / 50 AS bw FROM li a JOIN li b USING (l_orderkey) WHERE a.l_partkey < b.l_partkey GROUP BY 1, 2), "
    "n AS (SELECT p_partkey AS id, p_size / 50.0::DOUBLE AS cpu FROM part)",
    "clickpair": "p AS (SELECT user_id, lead(user_id) OVER (ORDER BY ts, event_id) AS nxt FROM events WHERE event_type = 'purchase'), "
    "e AS (SELECT DISTINCT least(user_id, nxt) AS src, greatest(user_id, nxt) AS dst FROM p WHERE nxt IS NOT NULL AND nxt <> user_id), "
    "n AS (SELECT user_id AS id, arg_max(1 - least(value, 500.0::DOUBLE) / 500, event_id) AS mem FROM events GROUP BY user_id)",
    "similar": "v AS (SELECT vec_id AS id, list_transform(embedding, lambda x: x::DOUBLE) AS e, label FROM embeddings), "
    "u AS (SELECT id, list_transform(e, lambda x: x / sqrt(list_dot_product(e, e))) AS e FROM v), "
    "k AS (SELECT a.id AS src, b.id AS dst, row_number() OVER (PARTITION BY a.id ORDER BY -round(list_dot_product(a.e, b.e), 12), b.id) AS r FROM u a JOIN u b ON a.id <> b.id), "
    "e AS (SELECT DISTINCT least(src, dst) AS src, greatest(src, dst) AS dst FROM k WHERE r <= 8), n AS (SELECT id, (label % 10) / 10.0::DOUBLE AS cpu FROM v)",
    "rack_tree": "e AS (SELECT n_nationkey + 1000000000 AS src, n_regionkey + 2000000000 AS dst FROM nation UNION ALL SELECT s_suppkey, s_nationkey + 1000000000 FROM supplier), "
    "n AS (SELECT s_suppkey AS id, (s_acctbal + 1000) / 11000 AS cpu FROM supplier UNION ALL SELECT DISTINCT id, 1.0::DOUBLE FROM (SELECT unnest([src, dst]) AS id FROM e) WHERE id >= 1000000000)",
    "weblink": "l AS (SELECT DISTINCT lower(regexp_extract(url, '://([^/?#]*)', 1)) AS h, unnest(regexp_extract_all(html, 'href=\"/([^\"/?#]*)', 1)) AS w FROM pages), "
    "g AS (SELECT h, w FROM l WHERE h <> '' AND w <> ''), nm AS (SELECT 'h:' || h AS name FROM g UNION SELECT 'w:' || w FROM g), "
    "ids AS (SELECT name, row_number() OVER (ORDER BY name) - 1 AS id FROM nm), "
    "e AS (SELECT a.id AS src, b.id AS dst FROM g JOIN ids a ON a.name = 'h:' || h JOIN ids b ON b.name = 'w:' || w), n AS (SELECT id, length(name) / 50.0::DOUBLE AS cpu FROM ids)",
    "chat": "c AS (SELECT conv_id, count(*) AS turns, max(length(text)) AS longest FROM conversations GROUP BY conv_id), "
    "i AS (SELECT dense_rank() OVER (ORDER BY conv_id) AS id, turns, longest FROM c), "
    "e AS (SELECT a.id AS src, b.id AS dst FROM i a JOIN i b ON a.longest = b.longest AND a.id < b.id), n AS (SELECT id, least(turns / 10.0::DOUBLE, 1.0::DOUBLE) AS cpu FROM i)",
    "doctopic": "g AS (SELECT lang, row_number() OVER (ORDER BY lang) + 1000000000 AS id FROM (SELECT DISTINCT lang FROM documents WHERE lang IS NOT NULL)), "
    "e AS (SELECT doc_id AS src, g.id AS dst FROM documents JOIN g USING (lang)), "
    "n AS (SELECT doc_id AS id, quality::DOUBLE AS cpu FROM documents LEFT JOIN labels USING (doc_id) UNION ALL SELECT id, 1.0::DOUBLE FROM g)",
}
BOTH = "b AS (SELECT src AS u, dst AS v, * EXCLUDE (src, dst) FROM e UNION ALL SELECT dst, src, * EXCLUDE (src, dst) FROM e)"


def _need(column: str, need: tuple[str, float]) -> str:
    op, value = need
    return f"{column} {SQL_OPS[op]} CAST({value!r} AS DOUBLE)"


def match(graph: str, request: RequestGraph, extra: str = "") -> str:
    """CTEs and a final ``m`` with all mappings: label-filtered directed edges joined left-deep along the request."""
    ctes, joined, seen, steps = [GRAPH[graph], BOTH], [], [], []
    if not request.edges:
        v = request.nodes[0]
        where = " AND ".join(_need(x, n) for x, n in request.needs[v].items()) or "true"
        return f"WITH {', '.join(ctes)}, m AS (SELECT id AS {v} FROM n WHERE {where})"
    left = sorted(request.edges)
    while left:
        u, v = next(e for e in left if not seen or set(e) & set(seen))
        left.remove((u, v))
        conds = [_need(f"x.{label}", need) for label, need in request.needs.get(u, {}).items()]
        conds += [_need(f"y.{label}", need) for label, need in request.needs.get(v, {}).items()]
        conds += [_need(f"b.{label}", need) for label, need in request.edge_needs.get((u, v), {}).items()]
        d = f"d{len(steps)}"
        ctes.append(f"{d} AS (SELECT b.u AS {u}, b.v AS {v} FROM b JOIN n x ON x.id = b.u JOIN n y ON y.id = b.v WHERE {' AND '.join(conds) or 'true'})")
        new = [w for w in (u, v) if w not in seen]
        old = [w for w in (u, v) if w in seen]
        if not steps:
            ctes.append(f"s0 AS (SELECT {u}, {v} FROM {d})")
        else:
            prev = f"s{len(steps) - 1}"
            differ = [f"{prev}.{a} <> {d}.{w}" for w in new for a in seen]
            cols = [f"{prev}.{a}" for a in seen] + [f"{d}.{w}" for w in new]
            on = " AND ".join(f"{prev}.{w} = {d}.{w}" for w in old)
            ctes.append(f"s{len(steps)} AS (SELECT {', '.join(cols)} FROM {prev} JOIN {d} ON {on} WHERE {' AND '.join(differ) or 'true'})")
        steps.append(d)
        seen += new
    ctes.append(f"m AS (SELECT {', '.join(request.nodes)} FROM s{len(steps) - 1})")
    return "WITH " + ", ".join([*ctes, *([extra] if extra else [])])


def fragments(graph: str, shape: Shape) -> str:
    """CTEs up to ``f`` (n1..nk): each occurrence once, by brute-force self joins."""
    name = [f"n{i + 1}" for i in range(shape.n_nodes)]
    froms, where, at = [], [], {}
    for k, (i, j) in enumerate(shape.edges):
        froms.append(f"b e{k}")
        for pos, side in ((i, "u"), (j, "v")):
            if pos in at:
                where.append(f"{at[pos]} = e{k}.{side}")
            else:
                at[pos] = f"e{k}.{side}"
    for i in at:
        where += [f"{at[i]} <> {at[j]}" for j in at if j > i]
    rows = f"r AS (SELECT {', '.join(f'{at[i]} AS {c}' for i, c in enumerate(name))} FROM {', '.join(froms)} WHERE {' AND '.join(where) or 'true'})"
    least = " AND ".join(f"({', '.join(name)}) <= ({', '.join(name[p] for p in perm)})" for perm in automorphisms(shape)[1:]) or "true"
    return f"WITH {GRAPH[graph]}, {BOTH}, {rows}, f AS (SELECT * FROM r WHERE {least})"


def labelled(graph: str, shape: Shape, labels: Sequence[str] = ("cpu",)) -> str:
    """... and ``t`` (n1..nk, x1..xd)."""
    ids = [f"n{i + 1}" for i in range(shape.n_nodes)]
    xs = [f"p{i}.{label}" for label in labels for i in range(len(ids))]
    joins = " ".join(f"JOIN n p{i} ON p{i}.id = f.{c}" for i, c in enumerate(ids))
    return f"{fragments(graph, shape)}, t AS (SELECT {', '.join(ids)}, {', '.join(f'{x} AS x{k}' for k, x in enumerate(xs, 1))} FROM f {joins})"


def digit_sum(x: str, cuts: str, density: int) -> str:
    """How many of a list of cuts lie at or below x."""
    return " + ".join(f"({x} >= {cuts}[{j}])::INT" for j in range(1, density)) or "0"


def gridded(graph: str, shape: Shape, density: int, labels: Sequence[str] = ("cpu",)) -> str:
    """... ``cuts`` (dim, j, cut) and ``c`` (n1..nk, x1..xd, b1..bd, cell)."""
    d = shape.n_nodes * len(labels)
    melt = " UNION ALL ".join(f"SELECT {i} AS dim, x{i} AS x FROM t" for i in range(1, d + 1))
    cuts = (
        f"melt AS ({melt}), ranked AS (SELECT dim, x, row_number() OVER (PARTITION BY dim ORDER BY x) AS rn, count(*) OVER (PARTITION BY dim) AS cnt FROM melt), "
        f"cuts AS (SELECT dim, j::INT AS j, x AS cut FROM ranked JOIN (SELECT unnest(range(1, {density})) AS j) ON rn = (j * cnt + {density} - 1) // {density})"
    )
    pivot = "cl AS (SELECT " + ", ".join(f"list(cut) FILTER (WHERE dim = {i}) AS c{i}" for i in range(1, d + 1)) + " FROM cuts)"
    digit = ", ".join(f"({digit_sum(f'x{i}', f'c{i}', density)})::SMALLINT AS b{i}" for i in range(1, d + 1))
    cell = " + ".join(f"b{i}::BIGINT * {density ** (i - 1)}" for i in range(1, d + 1))
    return f"{labelled(graph, shape, labels)}, {cuts}, {pivot}, g AS (SELECT t.*, {digit} FROM t, cl), c AS (SELECT *, {cell} AS cell FROM g)"


def digits_of(needs: Sequence[tuple[str, float] | None]) -> str:
    """A CTE ``q`` (q1..qd): the request's digits under ``cuts``."""
    return "q AS (SELECT " + ", ".join(f"(SELECT count(*) FROM cuts WHERE dim = {i} AND cut <= CAST({0.0 if n is None else n[1]!r} AS DOUBLE)) AS q{i}" for i, n in enumerate(needs, 1)) + ")"


def regions(needs: Sequence[tuple[str, float] | None]) -> str:
    """CASE over b and q columns: 2 full, 3 partial, 1 excluded (operator le)."""
    used = [i for i, n in enumerate(needs, 1) if n is not None]
    full, opened = " AND ".join(f"b{i} > q{i}" for i in used), " AND ".join(f"b{i} >= q{i}" for i in used)
    return f"CASE WHEN {full} THEN 2 WHEN {opened} THEN 3 ELSE 1 END"


def tied(needs: Sequence[tuple[str, float] | None]) -> str:
    return " + ".join(f"(b{i} = q{i})::INT" for i, n in enumerate(needs, 1) if n is not None)


def where_needs(needs: Sequence[tuple[str, float] | None]) -> str:
    return " AND ".join(_need(f"x{i}", n) for i, n in enumerate(needs, 1) if n is not None)
