"""Readers and writers, the SQL surface, label operators and streams."""

import json

import pytest
from pyspark.sql import functions as F
from pyspark.sql import types as T

from capmatch import labels, metrics, sql
from capmatch import workloads as w
from capmatch.baselines import backtrack
from capmatch.functions import udfs
from capmatch.graphs import label_trace, latest
from capmatch.operators import cells, match, mine, search
from capmatch.plans.canon import EDGE, PATH2, TRIANGLE
from capmatch.sources import tables
from capmatch.streaming import updates as stream


def rows(df):
    return sorted(map(tuple, df.collect()))


@pytest.mark.parametrize("fmt", ["csv", "json", "orc", "parquet"])
def test_edge_lists_round_trip(spark, small, tmp_path, fmt):
    edges = w.graph(spark, small, "supply").edges
    tables.write_edges(edges, str(tmp_path / fmt), fmt)
    assert rows(tables.read_edges(spark, str(tmp_path / fmt), fmt)) == rows(edges)


def test_text_edge_list(spark, tmp_path):
    (tmp_path / "as.txt").write_text("# comment\n1 2\n3\t4 # tail\n\nx y\n5,6\n")
    assert rows(tables.edge_list_text(spark, str(tmp_path / "as.txt"))) == [(1, 2), (3, 4), (5, 6)]


def test_require(spark):
    df = spark.createDataFrame([("1", "x"), ("q", "y")], "a string, b string")
    assert rows(tables.require(df.where("a = '1'"), T.StructType([T.StructField("a", T.LongType())]))) == [(1,)]
    with pytest.raises(ValueError):
        tables.require(df, T.StructType([T.StructField("zz", T.LongType())]))


def test_request_as_json_and_table_function(spark, small):
    ix = w.Indexes(spark, small, "lattice")
    text = json.dumps({"nodes": {"a": 0.3, "b": 0.5, "c": 0.7}, "edges": ["ab", "bc", "ca"]})
    assert rows(sql.match_request(ix, text)) == rows(w.matching("triangle")(spark, small))
    sql.register_functions(spark)
    assert spark.sql(f"SELECT count(DISTINCT reading) FROM shape_orientations('{TRIANGLE.code}')").first()[0] == 6


def test_beta_labels(spark, small):
    g = labels.beta_sample(w.graph(spark, small, "lattice"), 7.91, 7.03, 1)
    again = labels.beta_sample(w.graph(spark, small, "lattice"), 7.91, 7.03, 1)
    assert rows(g.nodes) == rows(again.nodes)
    fit = labels.beta_fit(g.nodes, F.col("cpu")).first()
    assert abs(fit["mean"] - 7.91 / 14.94) < 0.04


def batches(spark, small, path):
    """Event files of one day each, and a last one that repeats old events."""
    e = spark.read.parquet(f"{small}/events.parquet").withColumn("day", F.dayofmonth("ts"))
    for k, day in enumerate((11, 12, 13)):
        e.where(F.col("day") == day).drop("day").coalesce(1).write.parquet(f"{path}/d{k}")
    e.where("day = 10").drop("day").coalesce(1).write.parquet(f"{path}/d3")
    return f"{path}/*"


def test_stream_keeps_the_index_fresh(spark, small, tmp_path):
    path = batches(spark, small, str(tmp_path / "in"))
    kept = stream.MaintainedIndex.open(w.memory_index(spark, small, 5), str(tmp_path / "kept"))
    answers = []
    q = w.AFTER
    kept.watchers.append(stream.watch(q, w.memory_graph(spark, small), answers))
    first = w.memory_index(spark, small, 5)  # what the stream starts from; its own old versions are deleted
    run = stream.maintain(stream.read_updates(spark, path), kept, str(tmp_path / "cp"))
    run.awaitTermination(240)
    assert run.exception() is None and kept.version == 3 and len(kept.log) == 4
    g = w.memory_graph(spark, small)
    trace = label_trace(spark, small).where("ts < timestamp_ntz'2024-01-14'")
    now = latest(trace).withColumnRenamed("value", "new")
    nodes = g.nodes.join(now, "id", "left").select("id", F.coalesce("new", "mem").alias("mem"))
    want = cells.with_cells(mine.with_labels(mine.fragments(g, PATH2), PATH2, type(g)(nodes, g.edges, ("mem",))), first.cuts)
    assert rows(kept.index.table.select(*want.columns)) == rows(want)
    assert kept.log[3]["n_move"] == 0  # late updates changed nothing
    size = match.match({PATH2: first}, q).count() + sum(a.count() - b.count() for _, a, b in answers)
    assert size == match.match({PATH2: kept.index}, q).count()
    before = kept.index
    kept(spark.createDataFrame([(1, 0.5, None, 1)], "id long, value double, ts timestamp, seq long"), 3)
    assert kept.index is before and json.loads(kept.manifest())["version"] == 3
    again = stream.MaintainedIndex.open(w.memory_index(spark, small, 5), str(tmp_path / "kept"))
    assert again.version == 3 and again.log == kept.log and rows(again.index.table.select(*want.columns)) == rows(want)


@pytest.mark.parametrize("strategy,compact_at", [("delta", 9.0), ("delta", 0.0), ("rewrite", 0.5)])
def test_restart_loses_and_repeats_nothing(spark, small, tmp_path, strategy, compact_at):
    """The driver stops after two of four batches, once before its commit; a new one goes on from the manifest."""
    import os

    batches(spark, small, str(tmp_path / "in"))
    initial, folder = w.memory_index(spark, small, 5), str(tmp_path / "kept")
    frames = [graphs_trace(spark, f"{tmp_path}/in/d{k}") for k in range(4)]
    whole = stream.MaintainedIndex.open(initial, str(tmp_path / "whole"), strategy=strategy, compact_at=compact_at)
    for k, frame in enumerate(frames):
        whole(frame, k)
    first = stream.MaintainedIndex.open(initial, folder, strategy=strategy, compact_at=compact_at)
    first(frames[0], 0)
    first(frames[1], 1)

    def crash():
        raise RuntimeError("lost")

    first._commit = crash
    with pytest.raises(RuntimeError):
        first(frames[2], 2)
    second = stream.MaintainedIndex.open(initial, folder, strategy=strategy, compact_at=compact_at)
    assert second.version == 1
    for k, frame in enumerate(frames):  # the stream replays from where its checkpoint stands, or earlier
        second(frame, k)
    columns = whole.index.table.columns
    assert second.version == 3 and second.log == whole.log
    assert rows(second.index.table.select(*columns)) == rows(whole.index.table.select(*columns))
    assert rows(second.index.directory()) == rows(whole.index.directory())
    versions = [v for v in os.listdir(folder) if v.startswith("v") and os.listdir(f"{folder}/{v}")]
    assert len(versions) <= 4 and os.path.exists(f"{folder}/manifest.json")


def graphs_trace(spark, path):
    e = spark.read.parquet(path)
    return e.select((F.col("user_id") * 10 + F.col("event_id") % 10).alias("id"), (1 - F.least("value", F.lit(500.0)) / 500).alias("value"), F.col("ts").cast("timestamp").alias("ts"), F.col("event_id").alias("seq"))


def test_stream_joins(spark, small, tmp_path):
    path = batches(spark, small, str(tmp_path / "in"))
    up = stream.read_updates(spark, path)
    ix = w.memory_index(spark, small, 5)
    postings = mine.node_postings(ix.table.select(*ix.ids), PATH2).drop("pos")
    requests = spark.createDataFrame([(k, k * 7 % 150) for k in range(40)], "req_id long, id long").withColumn("asked", F.expr("timestamp'2024-01-11 00:00:00' + make_interval(0, 0, 0, 0, req_id * 2)"))
    requests.write.parquet(str(tmp_path / "req"))
    asked = spark.readStream.schema(requests.schema).parquet(str(tmp_path / "req"))
    frames = {"touching": stream.touching(up, postings), "after": stream.asked_after(up, asked, "12 hours", "30 days")}
    got = {}
    for name, df in frames.items():
        q = df.writeStream.format("memory").queryName(name).outputMode("append").option("checkpointLocation", str(tmp_path / name)).trigger(availableNow=True).start()
        q.awaitTermination(240)
        assert q.exception() is None
        got[name] = rows(spark.table(name))
    trace = graphs_trace(spark, path)
    assert got["touching"] == rows(trace.join(postings, "id").select("seq", "ts", "value", "n1", "n2", "n3")) != []
    near = requests.join(trace.withColumnRenamed("id", "node"), (F.col("id") == F.col("node")) & (F.col("ts") <= F.col("asked")) & (F.col("ts") > F.col("asked") - F.expr("INTERVAL 12 HOURS")))
    assert got["after"] == rows(near.select("req_id", "id", "asked", "value", "ts", "seq")) != []


def test_latest_state_and_windows(spark, small, tmp_path):
    path = batches(spark, small, str(tmp_path / "in"))
    want = {r["id"]: r["value"] for r in latest(label_trace(spark, small).where("ts >= timestamp_ntz'2024-01-10' and ts < timestamp_ntz'2024-01-14'")).collect()}
    up = stream.read_updates(spark, path)
    for k, df in enumerate((stream.latest_state(up), stream.latest_by_state(up))):
        q = df.writeStream.format("memory").queryName(f"last{k}").outputMode("update").option("checkpointLocation", str(tmp_path / f"cp{k}")).trigger(availableNow=True).start()
        q.awaitTermination(240)
        got = {}
        for r in sorted(spark.table(f"last{k}").collect(), key=lambda r: r["seq"]):
            got[r["id"]] = r["value"]
        assert got == want
    q = stream.windowed(up).writeStream.format("memory").queryName("win").outputMode("append").option("checkpointLocation", str(tmp_path / "cpw")).trigger(availableNow=True).start()
    q.awaitTermination(240)
    assert 1 <= spark.table("win").count() <= 4


def test_replayed_batch_is_written_once(spark, small, tmp_path):
    path = batches(spark, small, str(tmp_path / "in"))
    q = stream.parquet_sink(stream.deduplicated(stream.read_updates(spark, path)), str(tmp_path / "out"), str(tmp_path / "cps"))
    q.awaitTermination(240)
    assert spark.read.parquet(str(tmp_path / "out")).groupBy("id", "seq").count().where("count > 1").count() == 0


def test_user_functions(spark, small):
    sql.register_functions(spark)
    text = json.dumps({"nodes": {"a": 0.3, "b": {"cpu": ["ge", 0.5]}, "c": 0.7}, "edges": ["ab", "bc"]})
    got = rows(spark.sql(f"SELECT * FROM request_parts('{text}', '{EDGE.code} {PATH2.code}')"))
    assert {r[0] for r in got} == {"ab", "bc", "ab_bc"} and ("ab_bc", PATH2.code, 0, "b", '{"cpu": ["ge", 0.5]}') in got
    shapes = [([(0, 1), (1, 2), (2, 0)],), ([(7, 9), (9, 8)],), ([(0, 1), (2, 3)],), ([],), (None,)]
    df = spark.createDataFrame(shapes, "edges array<struct<i:int,j:int>>")
    df.createOrReplaceTempView("graphs")
    assert [r[0] for r in spark.sql("SELECT canon_code(edges) FROM graphs").collect()] == [TRIANGLE.code, PATH2.code, None, None, None]
    labelled = spark.createDataFrame([(k % 2, float(k)) for k in range(20)] + [(2, None)], "g int, x double")
    cuts = labelled.groupBy("g").agg(udfs.equi_depth_cuts(4)("x").alias("cuts"))
    assert rows(cuts) == [(0, [4.0, 8.0, 14.0]), (1, [5.0, 9.0, 15.0]), (2, [])]


def test_generated_sql_equals_the_probe(spark, small):
    ix = w.index(spark, small, "supply", PATH2)
    ix.table.createOrReplaceTempView("ix_supply")
    for needs in ([("le", 0.4), ("ge", 0.8), None], [("lt", 0.3), ("gt", 0.9), ("ne", 0.5)], [("eq", 0.5), None, None]):
        assert rows(spark.sql(sql.probe_sql(ix, "ix_supply", needs, ["a", "b", "c"]))) == rows(search.probe(ix, needs))


def test_comparisons_and_budgets(spark, small):
    ix, q = w.Indexes(spark, small, "lattice"), w.REQUESTS["tailtri"].request
    assert metrics.comparisons(ix, q) == metrics._comparisons_one_by_one(ix, q, match.request_fragments(q, ix))
    assert metrics.within(spark, 60, lambda: spark.range(10).count())[1] == 10
    assert metrics.within(spark, 1.0, lambda: spark.range(10**7).crossJoin(spark.range(10**7).toDF("x")).selectExpr("sum(id % 7 * x)").collect()) is None
    assert spark.range(5).count() == 5
    found = w.matching("triangle")(spark, small)
    assert metrics.exactness(found, backtrack.levelwise(w.graph(spark, small, "lattice"), w.REQUESTS["triangle"].request)) == {"recall": 1.0, "precision": 1.0}
