"""Operator queries around the methods: scans, labels, joins, aggregates, windows, sets, functions over capacity graphs."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from . import graphs, labels, oracle
from .functions import cell_code, dominates
from .graphs import label_trace, latest
from .operators import joins, match, mine, search
from .plans.canon import EDGE, PATH2, TRIANGLE
from .plans.decompose import request_fragments
from .plans.model import RequestGraph
from .sources.tables import table

Query = Callable[[SparkSession, str], DataFrame]


def _micros(x: str) -> str:
    return f"epoch_us({x})"


def requests_at(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Request arrivals: every order that falls into the trace's month, asking about its customer's node."""
    o = table(spark, sf_dir, "orders", ["o_orderkey", "o_custkey"])
    n = F.col("o_orderkey") % 2_592_000
    return o.select(F.col("o_orderkey").alias("req_id"), F.col("o_custkey").alias("id"), (F.lit("2024-01-01 00:00:00").cast("timestamp_ntz") + F.make_interval(secs=n)).alias("ts"))


REQ = "req AS (SELECT o_orderkey AS req_id, o_custkey AS id, TIMESTAMP '2024-01-01 00:00:00' + to_seconds(o_orderkey % 2592000) AS ts FROM orders)"


def _queries() -> tuple[dict[str, Query], dict[str, str]]:
    from .workloads import REQUESTS, Indexes, day_events, graph, index, matching

    q: dict[str, Query] = {}
    sql: dict[str, str] = {}

    def put(name: str, run: Query, text: str | None = None) -> None:
        q[name] = run
        if text is not None:
            sql[name] = text

    lat, tr = oracle.GRAPH["lattice"], oracle.TRACE
    nodes = lambda s, d: graph(s, d, "lattice").nodes

    # Scans, predicates, labels.
    put("scan_customer", lambda s, d: table(s, d, "customer", ["c_custkey", "c_acctbal"], "c_acctbal >= 5000"), "SELECT c_custkey, c_acctbal FROM customer WHERE c_acctbal >= 5000")
    put("label_trace", label_trace, f"WITH {tr} SELECT * FROM trace")
    cust = lambda s, d: table(s, d, "customer")
    put("norm_cpu", lambda s, d: labels.normalise(cust(s, d), "c_acctbal", -1000, 10000, "cpu").select("c_custkey", "cpu"), "SELECT c_custkey, (c_acctbal + 1000) / 11000 AS cpu FROM customer")
    put("norm_cpu_decimal", lambda s, d: labels.normalise(cust(s, d), "c_acctbal", -1000, 10000, "cpu", True).select("c_custkey", F.col("cpu").cast("string").alias("cpu")), "SELECT c_custkey, CAST(CAST((c_acctbal + 1000) / 11000 AS DECIMAL(18, 6)) AS VARCHAR) AS cpu FROM customer")
    put("filter_capacity", lambda s, d: labels.at_least(nodes(s, d), "cpu", 0.9).where(F.col("cpu").between(0.92, 0.99) & ~F.round("cpu", 2).isin(0.95, 0.97)), f"WITH {lat} SELECT id, cpu FROM n WHERE cpu >= 0.9 AND cpu BETWEEN 0.92 AND 0.99 AND round(cpu, 2) NOT IN (0.95, 0.97)")
    null_request = RequestGraph.of({"a": ("ne", 1.0)})
    put("filter_null_labels", lambda s, d: match.single_node(graph(s, d, "doctopic"), null_request), f"WITH {oracle.GRAPH['doctopic']} SELECT id AS a FROM n WHERE cpu <> 1.0")
    put("fill_null_labels", lambda s, d: labels.fill(graph(s, d, "doctopic").nodes, "cpu", 0.5), f"WITH {oracle.GRAPH['doctopic']} SELECT id, coalesce(cpu, 0.5) AS cpu FROM n")
    put("update_pick_30pct", lambda s, d: labels.pick_nodes(nodes(s, d), 30).select("id"), f"WITH {lat} SELECT id FROM n WHERE (id * 7919 + 7) % 100 < 30")
    put("beta_fit_cpu", lambda s, d: labels.beta_fit(nodes(s, d), F.col("cpu")).select(*[F.round(c, 6).alias(c) for c in ("mean", "variance", "a", "b")]), _beta(f"WITH {lat}, z AS (SELECT cpu AS x FROM n)"))
    put("beta_fit_mem", lambda s, d: labels.beta_fit(label_trace(s, d), F.col("value")).select(*[F.round(c, 6).alias(c) for c in ("mean", "variance", "a", "b")]), _beta(f"WITH {tr}, z AS (SELECT value AS x FROM trace)"))

    # Joins.
    def two(s, d, hint=None):
        r, ix = REQUESTS["path3"].request, Indexes(s, d, "lattice")
        left, right = [search.candidates(ix[PATH2], r, f) for f in request_fragments(r, (PATH2,))]
        return joins.join(left, right, hint=hint)

    path3 = f"{oracle.match('lattice', REQUESTS['path3'].request)} SELECT a, b, c, d FROM m"
    put("join_two_fragments", lambda s, d: two(s, d), path3)
    for hint in ("broadcast", "shuffle_hash", "merge"):
        put(f"join_two_fragments_{hint}", lambda s, d, hint=hint: two(s, d, hint), path3)
    put("join_path4", matching("path4", cover="edges_only"), f"{oracle.match('lattice', REQUESTS['path4'].request)} SELECT * FROM m")
    put("labels_left_mem", lambda s, d: labels.attach(nodes(s, d), latest(label_trace(s, d)), "mem"), f"WITH {lat}, {tr}, l AS (SELECT id, arg_max(value, seq) AS mem FROM trace GROUP BY id) SELECT n.id, cpu, mem FROM n LEFT JOIN l USING (id)")

    def full_diff(s, d):
        t = label_trace(s, d)
        day = lambda a, b: latest(t.where((F.col("ts") >= F.lit(a).cast("timestamp_ntz")) & (F.col("ts") < F.lit(b).cast("timestamp_ntz"))))
        old, new = day("2024-01-10", "2024-01-11").withColumnRenamed("value", "old"), day("2024-01-11", "2024-01-12").withColumnRenamed("value", "new")
        return old.join(new, "id", "full_outer")

    put("update_full_diff", full_diff, f"WITH {tr}, o AS (SELECT id, arg_max(value, seq) AS old FROM trace WHERE ts >= '2024-01-10' AND ts < '2024-01-11' GROUP BY id), w AS (SELECT id, arg_max(value, seq) AS new FROM trace WHERE ts >= '2024-01-11' AND ts < '2024-01-12' GROUP BY id) SELECT id, old, new FROM o FULL JOIN w USING (id)")
    tri = lambda s, d: mine.fragments(graph(s, d, "basket"), TRIANGLE).select(F.explode(F.array("n1", "n2", "n3")).alias("id"))
    tri_sql = f"{oracle.fragments('basket', TRIANGLE)}, t AS (SELECT unnest([n1, n2, n3]) AS id FROM f)"
    put("semi_nodes_in_triangle", lambda s, d: graph(s, d, "basket").nodes.join(tri(s, d), "id", "left_semi"), f"{tri_sql} SELECT id, cpu FROM n WHERE id IN (SELECT id FROM t)")
    put("anti_nodes_without_triangle", lambda s, d: graph(s, d, "basket").nodes.join(tri(s, d), "id", "left_anti"), f"{tri_sql} SELECT id, cpu FROM n WHERE id NOT IN (SELECT id FROM t)")

    def cell_requests(s, d):
        wanted = s.createDataFrame([(i, (i * 13) % 5, (i * 29) % 5) for i in range(20)], "frag int, q1 int, q2 int")
        cells = index(s, d, "lattice", EDGE).directory()
        return cells.join(F.broadcast(wanted), (F.col("b1") >= F.col("q1")) & (F.col("b2") >= F.col("q2"))).select("frag", "cell", "n")

    put("range_cells_requests", cell_requests, f"{oracle.gridded('lattice', EDGE, 5)} SELECT i::INT AS frag, cell, count(*) AS n FROM c JOIN (SELECT unnest(range(20)) AS i) ON b1 >= (i * 13) % 5 AND b2 >= (i * 29) % 5 GROUP BY ALL")
    put("asof_labels", lambda s, d: labels.as_of(requests_at(s, d), label_trace(s, d)), f"WITH {tr}, {REQ}, h AS (SELECT req_id, req.id, value, row_number() OVER (PARTITION BY req_id ORDER BY trace.ts DESC, seq DESC) AS rn FROM req LEFT JOIN trace ON trace.id = req.id AND trace.ts <= req.ts) SELECT req_id, id, value FROM h WHERE rn = 1")
    put("interval_updates", lambda s, d: labels.within(requests_at(s, d), label_trace(s, d), 86_400).select("req_id", "id", "n", F.round("total", 6).alias("total")), f"WITH {tr}, {REQ} SELECT req_id, req.id, count(*) AS n, round(sum(value), 6) AS total FROM req JOIN trace ON trace.id = req.id AND trace.ts <= req.ts AND trace.ts > req.ts - INTERVAL 1 DAY GROUP BY ALL")

    def lateral(s, d):
        ix = index(s, d, "lattice", EDGE).table.select("n1", "n2", "x1", "x2")
        wanted = s.createDataFrame([(0.5,), (0.7,), (0.9,)], "v double")
        ranked = ix.crossJoin(F.broadcast(wanted)).where((F.col("x1") >= F.col("v")) & (F.col("x2") >= F.col("v")))
        w = W.partitionBy("v").orderBy(F.desc(F.least("x1", "x2")), "n1", "n2")
        return ranked.withColumn("place", F.row_number().over(w)).where("place <= 5").select("v", "place", "n1", "n2")

    put("lateral_top_candidates", lateral, f"{oracle.labelled('lattice', EDGE)} SELECT v::DOUBLE AS v, place, n1, n2 FROM (VALUES (0.5), (0.7), (0.9)) w(v), LATERAL (SELECT n1, n2, row_number() OVER (ORDER BY least(x1, x2) DESC, n1, n2)::INT AS place FROM t WHERE x1 >= v AND x2 >= v) k WHERE place <= 5")

    # Aggregates.
    put("degree_histogram", lambda s, d: graphs.degree(graph(s, d, "supply")).groupBy("degree").agg(F.count("*").alias("nodes")), f"WITH {oracle.GRAPH['supply']}, g AS (SELECT id, count(*) AS degree FROM (SELECT unnest([src, dst]) AS id FROM e) GROUP BY id) SELECT degree, count(*) AS nodes FROM g GROUP BY degree")
    put("postings_per_node", lambda s, d: mine.posting_lists(mine.fragments(graph(s, d, "supply"), EDGE), EDGE).select("id", F.concat_ws(",", F.transform("fragments", lambda x: F.concat_ws("-", x["n1"], x["n2"]))).alias("fragments")), f"{oracle.fragments('supply', EDGE)}, p AS (SELECT unnest([n1, n2]) AS id, n1, n2 FROM f) SELECT id, string_agg(n1 || '-' || n2, ',' ORDER BY n1, n2) AS fragments FROM p GROUP BY id")
    put("distinct_nodes_covered", lambda s, d: tri(s, d).agg(F.count_distinct("id").alias("nodes"), F.count("*").alias("places")), f"{tri_sql} SELECT count(DISTINCT id) AS nodes, count(*) AS places FROM t")
    put("distinct_nodes_approx", lambda s, d: tri(s, d).agg(F.approx_count_distinct("id", 0.02).alias("nodes")))

    def cells_by(s, d):
        nd = [("le", 0.5), ("le", 0.2), ("le", 0.7)]
        return search.classify(index(s, d, "lattice", PATH2), nd)

    nd_sql = f"{oracle.gridded('lattice', PATH2, 5)}, {oracle.digits_of([('le', 0.5), ('le', 0.2), ('le', 0.7)])}, k AS (SELECT {oracle.regions([('le', 0.5), ('le', 0.2), ('le', 0.7)])} AS region, {oracle.tied([('le', 0.5), ('le', 0.2), ('le', 0.7)])} AS n_ties FROM c, q)"
    put("cube_regions", lambda s, d: cells_by(s, d).cube("region", "n_ties").agg(F.sum("n").alias("n")), f"{nd_sql} SELECT region, n_ties, count(*) AS n FROM k GROUP BY CUBE (region, n_ties)")
    put("gsets_candidates", lambda s, d: _gsets(cells_by(s, d)), f"{nd_sql} SELECT region, n_ties, count(*) AS n FROM k GROUP BY GROUPING SETS ((region), (n_ties), ())")
    put("rollup_updates", lambda s, d: day_events(s, d, 5).rollup("event", "old_cell").agg(F.count("*").alias("n")), _events_sql() + "SELECT event, old_cell, count(*) AS n FROM ev GROUP BY ROLLUP (event, old_cell)")
    put("pivot_density", _pivot, f"WITH {_counts('5')}, {_counts('25')} SELECT (SELECT max(n) FROM k5) AS d5, (SELECT max(n) FROM k25) AS d25")
    put("unpivot_labels", lambda s, d: index(s, d, "supply", EDGE).table.unpivot(["n1", "n2"], ["x1", "x2"], "dim", "x"), f"{oracle.labelled('supply', EDGE)} SELECT n1, n2, 'x1' AS dim, x1 AS x FROM t UNION ALL SELECT n1, n2, 'x2', x2 FROM t")
    put("latest_label", lambda s, d: latest(label_trace(s, d)), f"WITH {tr} SELECT id, arg_max(value, seq) AS value FROM trace GROUP BY id")

    # Windows and order.
    put("window_rank_capacity", _ranks, "SELECT c_custkey, rank() OVER w AS rank, dense_rank() OVER w AS dense, ntile(4) OVER w AS part, round(percent_rank() OVER w, 9) AS share, round(cume_dist() OVER w, 9) AS dist FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey)")
    put("label_changes", lambda s, d: labels.changes(label_trace(s, d)), f"WITH {tr} SELECT id, seq, value, lag(value) OVER w AS old, lead(value) OVER w AS next FROM trace WINDOW w AS (PARTITION BY id ORDER BY ts, seq)")
    put("rolling_mem_rows", lambda s, d: labels.rolling(label_trace(s, d), rows=5).withColumn("mean", F.round("mean", 9)), f"WITH {tr} SELECT id, seq, round(avg(value) OVER w, 9) AS mean, count(*) OVER w AS n FROM trace WINDOW w AS (PARTITION BY id ORDER BY ts, seq ROWS 4 PRECEDING)")
    put("rolling_mem_range", lambda s, d: labels.rolling(label_trace(s, d), seconds=86_400).withColumn("mean", F.round("mean", 9)), f"WITH {tr} SELECT id, seq, round(avg(value) OVER w, 9) AS mean, count(*) OVER w AS n FROM trace WINDOW w AS (PARTITION BY id ORDER BY ts RANGE BETWEEN INTERVAL 1 DAY PRECEDING AND CURRENT ROW)")
    put("topk_capacity", lambda s, d: labels.top(nodes(s, d), 20, "cpu"), f"WITH {lat} SELECT id, cpu FROM n ORDER BY cpu DESC, id LIMIT 20")
    nat = lambda s, d: cust(s, d).select(F.col("c_custkey").alias("id"), F.col("c_nationkey").alias("nation"), F.col("c_acctbal").alias("bal"))
    put("topk_per_nation", lambda s, d: labels.top(nat(s, d), 3, "bal", "nation"), "SELECT * FROM (SELECT c_custkey AS id, c_nationkey AS nation, c_acctbal AS bal, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey)::INT AS place FROM customer) WHERE place <= 3")

    # Sets.
    def fit(v: float, label: str = "a"):
        return lambda s, d: match.single_node(graph(s, d, "lattice"), RequestGraph.of({label: v}))

    hosts = f"WITH {lat}, p AS (SELECT id AS a FROM n WHERE cpu >= 0.7), r AS (SELECT id AS a FROM n WHERE cpu >= 0.2 AND cpu <= 0.8)"
    low = lambda s, d: nodes(s, d).where("cpu >= 0.2 and cpu <= 0.8").select(F.col("id").alias("a"))
    put("set_intersect_hosts", lambda s, d: fit(0.7)(s, d).intersect(low(s, d)), f"{hosts} SELECT a FROM p INTERSECT SELECT a FROM r")
    put("set_except_hosts", lambda s, d: fit(0.7)(s, d).exceptAll(low(s, d)), f"{hosts} SELECT a FROM p EXCEPT ALL SELECT a FROM r")
    put("set_union_hosts", lambda s, d: fit(0.7)(s, d).union(low(s, d)).distinct(), f"{hosts} SELECT a FROM p UNION SELECT a FROM r")
    put("set_union_orient", _orientations, f"{oracle.match('lattice', REQUESTS['path2'].request)} SELECT a, b, c FROM m")
    put("components_supply", _components, _components_sql())

    # Functions.
    put("cell_code_base", lambda s, d: index(s, d, "supply", PATH2).directory().select("cell", cell_code(F.col("cell"), 5, 3).alias("code")), f"{oracle.gridded('supply', PATH2, 5)} SELECT DISTINCT cell, b3::VARCHAR || b2::VARCHAR || b1::VARCHAR AS code FROM c")
    put("updates_per_day", lambda s, d: label_trace(s, d).groupBy(F.date_trunc("day", "ts").cast("string").alias("day")).agg(F.count("*").alias("n"), F.count_distinct("id").alias("nodes")), f"WITH {tr} SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS day, count(*) AS n, count(DISTINCT id) AS nodes FROM trace GROUP BY 1")
    put("updates_sliding", _sliding, f"WITH {tr}, w AS (SELECT id, date_trunc('day', ts) - to_days(k::INT) AS day FROM trace, (SELECT unnest([0, 1, 2]) AS k)) SELECT strftime(day, '%Y-%m-%d') AS day, count(*) AS n, count(DISTINCT id) AS nodes FROM w GROUP BY day")
    put("updates_session", _sessions, f"WITH {tr}, g AS (SELECT id, ts, CASE WHEN ts < lag(ts) OVER (PARTITION BY id ORDER BY ts) + INTERVAL 12 HOUR THEN 0 ELSE 1 END AS fresh FROM trace), s AS (SELECT id, sum(fresh) OVER (PARTITION BY id ORDER BY ts) AS k FROM g) SELECT id, count(DISTINCT k) AS sessions, count(*) AS n FROM s GROUP BY id")
    put("array_dominance", _dominance, "SELECT vec_id, len(list_filter(embedding, lambda x: x::DOUBLE >= -2.5)) = len(embedding) AS ok FROM embeddings")
    put("json_props_k", lambda s, d: table(s, d, "events").groupBy(F.get_json_object("props", "$.k").cast("int").alias("k")).agg(F.count("*").alias("n")), "SELECT CAST(json_extract(props, '$.k') AS INT) AS k, count(*) AS n FROM events GROUP BY 1")
    put("sql_match_path2", _sql_surface, f"{oracle.match('lattice', REQUESTS['path2'].request)} SELECT a, b, c FROM m")
    return q, sql


def _beta(ctes: str) -> str:
    return f"{ctes}, s AS (SELECT avg(x) AS mean, var_samp(x) AS variance FROM z), k AS (SELECT *, mean * (1 - mean) / variance - 1 AS k FROM s) SELECT round(mean, 6) AS mean, round(variance, 6) AS variance, round(mean * k, 6) AS a, round((1 - mean) * k, 6) AS b FROM k"


def _gsets(df: DataFrame) -> DataFrame:
    return df.groupingSets([[F.col("region")], [F.col("n_ties")], []], "region", "n_ties").agg(F.sum("n").alias("n"))


def _events_sql() -> str:
    from .workloads import _update_sql

    return _update_sql(5).rstrip() + ", ev AS (SELECT old_cell, CASE WHEN old_cell = new_cell THEN 'stay' ELSE 'move' END AS event FROM h) "


def _counts(density: str) -> str:
    inner = oracle.gridded("supply", EDGE, int(density))
    return f"k{density} AS (SELECT cell, count(*) AS n FROM ({inner} SELECT cell FROM c) GROUP BY cell)"


def _ranks(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = W.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey")
    shares = {"share": F.percent_rank(), "dist": F.cume_dist()}
    places = {"rank": F.rank(), "dense": F.dense_rank(), "part": F.ntile(4)}
    return table(spark, sf_dir, "customer").select("c_custkey", *[f.over(w).alias(k) for k, f in places.items()], *[F.round(f.over(w), 9).alias(k) for k, f in shares.items()])


def _dominance(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Whether all components reach -2.5."""
    whole = F.transform("embedding", lambda x: x.cast("double"))
    return table(spark, sf_dir, "embeddings").select("vec_id", dominates(whole, F.array_repeat(F.lit(-2.5), F.size("embedding"))).alias("ok"))


def _pivot(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Largest cell by density, one column for each."""
    from .workloads import index

    rows = None
    for density in (5, 25):
        part = index(spark, sf_dir, "supply", EDGE, density).directory().select(F.lit(f"d{density}").alias("density"), "n")
        rows = part if rows is None else rows.unionByName(part)
    return rows.groupBy().pivot("density", ["d5", "d25"]).agg(F.max("n"))


def _orientations(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The two readings of a path, each probed for itself, and their union."""
    from .workloads import REQUESTS, index

    r, ix = REQUESTS["path2"].request, index(spark, sf_dir, "lattice", PATH2)
    (f,) = request_fragments(r, (PATH2,))
    parts = [search.probe(ix, search.needs_of(ix, r, names)).toDF(*names) for names in f.orientations()]
    return parts[0].unionByName(parts[1])


def _sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Updates and touched nodes in windows of three days, one starting each day."""
    t = label_trace(spark, sf_dir).withColumn("t", F.col("ts").cast("timestamp"))
    w = F.window("t", "3 days", "1 day")
    return t.groupBy(w.alias("w")).agg(F.count("*").alias("n"), F.count_distinct("id").alias("nodes")).select(F.date_format("w.start", "yyyy-MM-dd").alias("day"), "n", "nodes")


def _sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bursts of updates of a node with gaps under 12 hours."""
    t = label_trace(spark, sf_dir).withColumn("t", F.col("ts").cast("timestamp"))
    per = t.groupBy("id", F.session_window("t", "12 hours").alias("w")).agg(F.count("*").alias("n"))
    return per.groupBy("id").agg(F.count("*").alias("sessions"), F.sum("n").alias("n"))


def _components(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .operators.components import components
    from .workloads import graph

    return components(graph(spark, sf_dir, "supply").edges).groupBy("root").agg(F.count("*").alias("nodes"))


def _components_sql() -> str:
    return (
        f"WITH RECURSIVE {oracle.GRAPH['supply']}, {oracle.BOTH}, r(id, root) AS (SELECT u, u FROM b UNION SELECT b.v, r.root FROM r JOIN b ON b.u = r.id WHERE r.root < b.v), "
        "c AS (SELECT id, min(root) AS root FROM r GROUP BY id) SELECT root, count(*) AS nodes FROM c GROUP BY root"
    )


def _sql_surface(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same answer through registered views and SQL text."""
    from .sql import fragment_sql, register
    from .workloads import REQUESTS, graph, index

    ix, q = index(spark, sf_dir, "lattice", PATH2), REQUESTS["path2"].request
    register(spark, graph(spark, sf_dir, "lattice"), {"path2": ix})
    (f,) = request_fragments(q, (PATH2,))
    return spark.sql(fragment_sql(ix, "ix_path2", q, f))


def queries() -> dict[str, Query]:
    return _queries()[0]


def oracle_sql() -> dict[str, str]:
    return _queries()[1]
