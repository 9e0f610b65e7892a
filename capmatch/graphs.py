"""Capacity graphs and how the given tables become some."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .operators.nearest import nearest
from .operators.ranks import numbered
from .sources.storage import durable
from .sources.tables import label_trace, table

#: Most vectors whose nearest neighbours are found by comparing all pairs; most conversations of one length that are joined.
MOST_VECTORS, MOST_TIED = 100_000, 2_000
#: Mixed radices of the lattice by number of nodes.
RADICES = {150: (5, 6, 5), 1500: (5, 5, 6, 5, 2), 15000: (5, 5, 5, 5, 4, 3, 2)}
PART_SHIFT = 10**9


@dataclass(frozen=True)
class CapacityGraph:
    """``nodes(id, labels...)`` and ``edges(src, dst, labels...)`` with src < dst, one row for each link."""

    nodes: DataFrame
    edges: DataFrame
    node_labels: tuple[str, ...] = ("cpu",)
    edge_labels: tuple[str, ...] = ()

    @property
    def both_ways(self) -> DataFrame:
        return symmetrise(self.edges)


def symmetrise(edges: DataFrame) -> DataFrame:
    """(u, v, labels...) for either direction of each edge."""
    rest = [c for c in edges.columns if c not in ("src", "dst")]
    ends = lambda a, b: edges.select(F.col(a).alias("u"), F.col(b).alias("v"), *rest)
    return ends("src", "dst").unionByName(ends("dst", "src"))


def undirected(edges: DataFrame) -> DataFrame:
    """Distinct (src, dst) with src < dst; loops go."""
    low, high = F.least("src", "dst"), F.greatest("src", "dst")
    return edges.where("src <> dst").select(low.alias("src"), high.alias("dst")).distinct()


def capacity_graph(nodes: DataFrame, edges: DataFrame, node_labels: tuple[str, ...] = ("cpu",), edge_labels: tuple[str, ...] = (), check: bool = True) -> CapacityGraph:
    """Orients edges and checks that ids are unique, ends exist and there is no loop or double edge."""
    low, high = F.least("src", "dst"), F.greatest("src", "dst")
    edges = edges.select(low.alias("src"), high.alias("dst"), *edge_labels)
    nodes = nodes.select("id", *node_labels)
    if check:
        if edges.where("src = dst or src is null or dst is null").limit(1).count():
            raise ValueError("an edge is a loop or lacks an end")
        if nodes.groupBy("id").count().where("count > 1").limit(1).count():
            raise ValueError("a node id repeats")
        if edges.groupBy("src", "dst").count().where("count > 1").limit(1).count():
            raise ValueError("an edge repeats")
        ends = edges.select(F.explode(F.array("src", "dst")).alias("id")).distinct()
        if ends.join(nodes, "id", "left_anti").limit(1).count():
            raise ValueError("an edge ends at an unknown node")
    return CapacityGraph(nodes, edges, tuple(node_labels), tuple(edge_labels))


def degree(g: CapacityGraph) -> DataFrame:
    return g.edges.select(F.explode(F.array("src", "dst")).alias("id")).groupBy("id").agg(F.count("*").alias("degree"))


def radices(n: int) -> tuple[int, ...]:
    """Radices whose product is n: the listed ones, else prime factors from the largest."""
    if n in RADICES:
        return RADICES[n]
    out, p = [], 2
    while n > 1:
        while n % p == 0:
            out.append(p)
            n //= p
        p += 1
    return tuple(reversed(out)) or (1,)


def _steps_of(stride: int):
    return lambda k: F.col("src") + k * stride


def lattice_edges(ids: DataFrame, dims: tuple[int, ...], least: int | None = None) -> DataFrame:
    """Edges between ids whose mixed-radix digits differ in one place. Ids are 0..n-1, so partners are computed, not
    joined; with ``least`` the lattice is cut to ids below it."""
    partners, stride = [], 1
    for radix in dims:
        digit = F.floor(F.col("src") / stride) % radix
        steps = F.when(digit < radix - 1, F.sequence(F.lit(1), (radix - 1 - digit).cast("int"))).otherwise(F.array().cast("array<int>"))
        partners.append(F.transform(steps, _steps_of(stride)))
        stride *= radix
    edges = ids.select(F.col("id").alias("src")).select("src", F.explode(F.concat(*partners)).alias("dst"))
    return edges.where(f"src < {least} and dst < {least}") if least is not None else edges


def cpu(acctbal: str):
    return ((F.col(acctbal) + 1000) / 11000).alias("cpu")


def latest(trace: DataFrame) -> DataFrame:
    """(id, value) of the last update of each id, by time, then sequence number."""
    return trace.groupBy("id").agg(F.max_by("value", F.struct("ts", "seq")).alias("value"))


def lattice(spark: SparkSession, sf_dir: str, least: int | None = None, mem: bool = False) -> CapacityGraph:
    nodes = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("id"), cpu("c_acctbal"))
    edges = lattice_edges(nodes, radices(nodes.count()), least)
    if least is not None:
        nodes = nodes.where(F.col("id") < least)
    labels = ("cpu",)
    if mem:
        nodes, labels = with_memory(nodes, label_trace(spark, sf_dir)), ("cpu", "mem")
    return CapacityGraph(nodes, edges, labels)


def with_memory(nodes: DataFrame, trace: DataFrame) -> DataFrame:
    """``mem``: the latest value of the trace; a node without one is idle (1.0)."""
    return nodes.join(latest(trace), "id", "left").withColumn("mem", F.coalesce("value", F.lit(1.0))).drop("value")


def supply(spark: SparkSession, sf_dir: str) -> CapacityGraph:
    lines = table(spark, sf_dir, "lineitem", ["l_suppkey", "l_partkey"], "l_quantity >= 49")
    edges = lines.select(F.col("l_suppkey").alias("src"), (F.col("l_partkey") + PART_SHIFT).alias("dst")).distinct()
    suppliers = table(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("id"), cpu("s_acctbal"))
    parts = table(spark, sf_dir, "part").select((F.col("p_partkey") + PART_SHIFT).alias("id"), (F.col("p_size") / 50.0).alias("cpu"))
    return CapacityGraph(suppliers.unionByName(parts), edges)


def basket(spark: SparkSession, sf_dir: str) -> CapacityGraph:
    lines = table(spark, sf_dir, "lineitem", ["l_orderkey", "l_partkey", "l_quantity"], "l_quantity >= 40")
    other = lines.select("l_orderkey", F.col("l_partkey").alias("dst"), F.col("l_quantity").alias("q"))
    pairs = lines.join(other, "l_orderkey").where("l_partkey < dst")
    edges = pairs.groupBy(F.col("l_partkey").alias("src"), "dst").agg((F.max(F.least("l_quantity", "q")) / 50).alias("bw"))
    nodes = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("id"), (F.col("p_size") / 50.0).alias("cpu"))
    return CapacityGraph(nodes, edges, ("cpu",), ("bw",))


def clickpair(spark: SparkSession, sf_dir: str) -> CapacityGraph:
    """Users of consecutive purchases; one global order, so events are dealt by day and days are stitched."""
    e = table(spark, sf_dir, "events", ["event_id", "user_id", "ts", "value"], "event_type = 'purchase'")
    e = e.withColumn("day", F.date_trunc("day", "ts"))
    w = W.partitionBy("day").orderBy("ts", "event_id")
    inside = e.select("day", "user_id", F.lead("user_id").over(w).alias("next"))
    days = e.groupBy("day").agg(F.min_by("user_id", F.struct("ts", "event_id")).alias("first"), F.max_by("user_id", F.struct("ts", "event_id")).alias("last"))
    seams = days.select(F.col("last").alias("user_id"), F.lead("first").over(W.orderBy("day")).alias("next"))
    pairs = inside.select("user_id", "next").unionByName(seams).where("next is not null")
    edges = undirected(pairs.select(F.col("user_id").alias("src"), F.col("next").alias("dst")))
    value = (1 - F.least("value", F.lit(500.0)) / 500).alias("value")
    trace = table(spark, sf_dir, "events").select(F.col("user_id").alias("id"), value, "ts", F.col("event_id").alias("seq"))
    nodes = latest(trace).select("id", F.col("value").alias("mem"))
    return CapacityGraph(nodes, edges, ("mem",))


def similar(spark: SparkSession, sf_dir: str, k: int = 8) -> CapacityGraph:
    """k nearest neighbours by cosine, symmetrised. Exact over all pairs, so larger vector tables are refused: this
    builds a test graph, not an index."""
    if table(spark, sf_dir, "embeddings").limit(MOST_VECTORS + 1).count() > MOST_VECTORS:
        raise ValueError(f"more than {MOST_VECTORS} vectors: build the neighbours with an index of your own and read them as edges")
    v = table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("id"), F.transform("embedding", lambda x: x.cast("double")).alias("e"), "label")
    norm = F.sqrt(F.aggregate("e", F.lit(0.0), lambda a, x: a + x * x))
    v = v.select("id", "label", F.transform("e", lambda x: x / norm).alias("e"))
    edges = durable(undirected(nearest(v, k)), "neighbours")
    return CapacityGraph(v.select("id", ((F.col("label") % 10) / 10.0).alias("cpu")), edges)


def rack_tree(spark: SparkSession, sf_dir: str) -> CapacityGraph:
    """Region, nation, supplier: a tree. Regions have ids from 2e9, nations from 1e9."""
    n = table(spark, sf_dir, "nation").select(F.col("n_nationkey").cast("long").alias("n"), F.col("n_regionkey").cast("long").alias("r"))
    s = table(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("s"), F.col("s_nationkey").cast("long").alias("n"), cpu("s_acctbal"))
    edges = n.select((F.col("n") + 10**9).alias("src"), (F.col("r") + 2 * 10**9).alias("dst")).unionByName(s.select(F.col("s").alias("src"), (F.col("n") + 10**9).alias("dst")))
    inner = edges.select(F.explode(F.array("src", "dst")).alias("id")).where(f"id >= {10**9}").distinct().withColumn("cpu", F.lit(1.0))
    return CapacityGraph(s.select(F.col("s").alias("id"), "cpu").unionByName(inner), edges)


def weblink(spark: SparkSession, sf_dir: str) -> CapacityGraph:
    """Host of a page to the first word of each link's path; dense ids by name, hosts first."""
    p = table(spark, sf_dir, "pages", ["url", "html"])
    host = F.lower(F.regexp_extract("url", "://([^/?#]*)", 1))
    links = p.select(host.alias("host"), F.explode(F.regexp_extract_all("html", F.lit('href="/([^"/?#]*)'), F.lit(1))).alias("word"))
    links = links.where("host <> '' and word <> ''").distinct()
    names = links.select(F.concat(F.lit("h:"), "host").alias("name")).unionByName(links.select(F.concat(F.lit("w:"), "word").alias("name"))).distinct()
    ids = numbered(names, ["name"], "id")
    a, b = ids.select(F.col("name").alias("hn"), F.col("id").alias("src")), ids.select(F.col("name").alias("wn"), F.col("id").alias("dst"))
    edges = links.join(a, F.concat(F.lit("h:"), "host") == F.col("hn")).join(b, F.concat(F.lit("w:"), "word") == F.col("wn")).select("src", "dst")
    return CapacityGraph(ids.select("id", (F.char_length("name") / 50.0).alias("cpu")), edges)


def chat(spark: SparkSession, sf_dir: str) -> CapacityGraph:
    """Conversations joined when their longest turns are equally long: many ties, so a length that too many share is refused."""
    c = table(spark, sf_dir, "conversations", ["conv_id", "turn", "text"])
    per = c.groupBy("conv_id").agg(F.count("*").alias("turns"), F.max(F.char_length("text")).alias("longest"))
    if per.groupBy("longest").count().where(F.col("count") > MOST_TIED).limit(1).count():
        raise ValueError(f"more than {MOST_TIED} conversations of one length: their pairs would be too many edges")
    ids = numbered(per, ["conv_id"], "id").select((F.col("id") + 1).alias("id"), "turns", "longest")
    a = ids.select(F.col("id").alias("src"), "longest")
    edges = a.join(ids.select(F.col("id").alias("dst"), "longest"), "longest").where("src < dst").select("src", "dst")
    return CapacityGraph(ids.select("id", F.least(F.col("turns") / 10.0, F.lit(1.0)).alias("cpu")), edges)


def doctopic(spark: SparkSession, sf_dir: str) -> CapacityGraph:
    """Documents and their language; ``cpu`` is the quality label, null where a document has none."""
    d = table(spark, sf_dir, "documents", ["doc_id", "lang"])
    langs = d.select("lang").where("lang is not null").distinct().select("lang", (F.row_number().over(W.orderBy("lang")) + 10**9).cast("long").alias("id"))
    q = table(spark, sf_dir, "labels").select("doc_id", F.col("quality").cast("double").alias("cpu"))
    edges = d.join(langs, "lang").select(F.col("doc_id").alias("src"), F.col("id").alias("dst"))
    nodes = d.join(q, "doc_id", "left").select(F.col("doc_id").alias("id"), "cpu")
    return CapacityGraph(nodes.unionByName(langs.select("id", F.lit(1.0).alias("cpu"))), edges)


GRAPHS = {f.__name__: f for f in (lattice, supply, basket, clickpair, similar, rack_tree, weblink, chat, doctopic)}
