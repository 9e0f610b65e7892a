"""Label updates as a stream: event time, late rows, latest state, and an index that follows."""

from __future__ import annotations

import json
from collections.abc import Callable, Iterator
from dataclasses import dataclass, field, replace

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..graphs import CapacityGraph
from ..operators import update
from ..operators.cells import CellIndex
from ..plans.model import RequestGraph
from ..shipping import ship
from ..sources.storage import durable

EVENTS = T.StructType(
    [
        T.StructField("event_id", T.LongType()),
        T.StructField("ts", T.TimestampNTZType()),
        T.StructField("user_id", T.LongType()),
        T.StructField("event_type", T.StringType()),
        T.StructField("value", T.DoubleType()),
        T.StructField("props", T.StringType()),
    ]
)


def read_updates(spark: SparkSession, path: str, files: int = 1) -> DataFrame:
    """(id, value, ts, seq) from a folder of event files, ``files`` of them a batch."""
    rows = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files).parquet(path)
    return rows.select(
        (F.col("user_id") * 10 + F.col("event_id") % 10).alias("id"),
        (1 - F.least("value", F.lit(500.0)) / 500).alias("value"),
        F.col("ts").cast("timestamp").alias("ts"),
        F.col("event_id").alias("seq"),
    )


def load_stream(spark: SparkSession, per_second: int, nodes: int) -> DataFrame:
    """Synthetic updates at a fixed rate, for load tests."""
    rows = spark.readStream.format("rate").option("rowsPerSecond", per_second).load()
    return rows.select(F.pmod(F.col("value") * 7919, F.lit(nodes)).alias("id"), (F.pmod(F.xxhash64("value"), F.lit(1000)) / 1000.0).alias("value"), F.col("timestamp").alias("ts"), F.col("value").alias("seq"))


def deduplicated(updates: DataFrame, late: str = "1 day") -> DataFrame:
    """Each update once, as far back as ``late``; older ones are dropped by the watermark."""
    return updates.withWatermark("ts", late).dropDuplicatesWithinWatermark(["id", "seq"])


def windowed(updates: DataFrame, width: str = "1 day", slide: str | None = None, late: str = "1 day") -> DataFrame:
    """Updates and touched nodes (approximate: exact distinct counts need unbounded state) by window."""
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    return updates.withWatermark("ts", late).groupBy(w).agg(F.count("*").alias("n"), F.approx_count_distinct("id").alias("nodes"))


def bursts(updates: DataFrame, gap: str = "12 hours", late: str = "1 day") -> DataFrame:
    return updates.withWatermark("ts", late).groupBy("id", F.session_window("ts", gap)).agg(F.count("*").alias("n"))


def latest_state(updates: DataFrame) -> DataFrame:
    """The last update of each node, whatever the order of arrival: an aggregate in update mode."""
    return updates.groupBy("id").agg(F.max(F.struct("ts", "seq", "value")).alias("last")).select("id", "last.*")


def latest_by_state(updates: DataFrame) -> DataFrame:
    """The same with explicit state: a row is emitted only when it is newer than what the node has."""
    ship(updates.sparkSession)
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    def newer(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        best = state.get if state.exists else None
        before = best
        for pdf in batches:
            for ts, seq, value in zip(pdf["ts"], pdf["seq"], pdf["value"], strict=True):
                row = (pd.Timestamp(ts).value // 1000, int(seq), float(value))
                if best is None or row[:2] > best[:2]:
                    best = row
        if best is not None and best != before:
            state.update(best)
            yield pd.DataFrame({"id": [key[0]], "micros": [best[0]], "seq": [best[1]], "value": [best[2]]})

    return updates.groupBy("id").applyInPandasWithState(newer, "id long, micros long, seq long, value double", "micros long, seq long, value double", "update", GroupStateTimeout.NoTimeout)


@dataclass
class MaintainedIndex:
    """An index that a stream keeps fresh, batch by batch.

    All state is on shared storage under ``folder``: for each version the index (or its
    delta), the time and number of each node's last update, and a manifest that names
    them. A batch is applied when its manifest is in place, which is one rename; so after
    a crash or restart (``open``) the stream's checkpoint replays the batch that wasn't
    committed onto the version that was, and a batch number at or below ``version`` is
    skipped. Late and repeated updates lose against ``applied``. Readers use ``index``,
    the last committed version, and never wait; the version before it is kept for those
    who still read it, older ones are deleted.

    ``delta`` writes touched rows only; once the delta holds more than ``compact_at`` of
    the base's rows both are written as a new base.
    """

    index: CellIndex
    folder: str
    label: str = "mem"
    strategy: str = "delta"
    compact_at: float = 0.5
    version: int = -1
    applied: DataFrame | None = None
    log: list[dict] = field(default_factory=list)
    watchers: list[Callable[[CellIndex, CellIndex, int], None]] = field(default_factory=list)
    paths: dict = field(default_factory=dict)

    @staticmethod
    def open(initial: CellIndex, folder: str, label: str = "mem", strategy: str = "delta", compact_at: float = 0.5) -> MaintainedIndex:
        """The last committed version in ``folder``, or the initial index, stored there, if nothing is committed."""
        spark = initial.table.sparkSession
        kept = MaintainedIndex(initial, folder, label, strategy, compact_at)
        found = _read_text(spark, f"{folder}/manifest.json")
        if found is None:
            kept.paths = {"base": f"{folder}/v-1/base", "delta": None, "applied": None}
            initial.save(kept.paths["base"])
            kept._commit()
        else:
            m = json.loads(found)
            kept.version, kept.log, kept.paths = m["version"], m["log"], m["paths"]
        kept._load()
        return kept

    def _load(self) -> None:
        spark, p = self.index.table.sparkSession, self.paths
        index = CellIndex.load(spark, p["base"])
        if p["delta"]:
            index = update.over(replace(index, base=index.table, cells=spark.read.parquet(p["directory"])), spark.read.schema(index.table.schema).parquet(p["delta"]))
        self.index = index
        self.applied = spark.read.parquet(p["applied"]) if p["applied"] else None

    def _commit(self) -> None:
        _write_text(self.index.table.sparkSession, f"{self.folder}/manifest.json", self.manifest())

    def __call__(self, batch: DataFrame, batch_id: int) -> None:
        if batch_id <= self.version:
            return
        spark, here = self.index.table.sparkSession, f"{self.folder}/v{batch_id}"
        fresh = batch.groupBy("id").agg(F.max(F.struct("ts", "seq", "value")).alias("last")).select("id", "last.*")
        if self.applied is not None:
            old = self.applied.select("id", F.col("ts").alias("old_ts"), F.col("seq").alias("old_seq"))
            fresh = fresh.join(old, "id", "left").where(update.fresher(F.col("ts"), F.col("seq"), F.col("old_ts"), F.col("old_seq"))).drop("old_ts", "old_seq")
        fresh = durable(fresh, "batch")
        done = update.apply(self.index, fresh, self.label, self.strategy)
        stats = update.summary(done.changes).first().asDict()
        kept = fresh.select("id", "ts", "seq")
        if self.applied is not None:
            kept = kept.unionByName(self.applied.join(fresh, "id", "left_anti"))
        paths = {"base": self.paths["base"], "delta": None, "directory": None, "applied": f"{here}/applied"}
        kept.write.mode("overwrite").parquet(paths["applied"])
        if done.index.delta is not None and done.index.delta.count() <= self.compact_at * done.index.base.count():
            paths |= {"delta": f"{here}/delta", "directory": f"{here}/directory"}
            done.index.delta.write.mode("overwrite").parquet(paths["delta"])
            done.index.cells.write.mode("overwrite").parquet(paths["directory"])
        else:
            paths["base"] = f"{here}/base"
            done.index.save(paths["base"])
        before, last = self.index, self.paths
        self.version, self.paths, self.log = batch_id, paths, [*self.log, {"batch": batch_id, **stats}]
        self._commit()
        self._load()
        for watch in self.watchers:
            watch(before, self.index, batch_id)
        _keep_only(spark, self.folder, {p for paths in (self.paths, last) for p in paths.values() if p})

    def manifest(self) -> str:
        return json.dumps({"version": self.version, "log": self.log, "paths": self.paths})


def _fs(spark: SparkSession, path: str):
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    return where.getFileSystem(spark._jsc.hadoopConfiguration()), where


def _read_text(spark: SparkSession, path: str) -> str | None:
    fs, where = _fs(spark, path)
    if not fs.exists(where):
        return None
    return "\n".join(r["value"] for r in spark.read.text(path).collect())


def _write_text(spark: SparkSession, path: str, text: str) -> None:
    """In place by a rename: readers see the old text or the new."""
    fs, new = _fs(spark, f"{path}.new")
    out = fs.create(new, True)
    out.write(bytearray(text.encode()))
    out.close()
    options = spark._jvm.org.apache.hadoop.fs.Options.Rename.OVERWRITE
    array = spark._sc._gateway.new_array(spark._jvm.org.apache.hadoop.fs.Options.Rename, 1)
    array[0] = options
    context = spark._jvm.org.apache.hadoop.fs.FileContext.getFileContext(new.toUri(), spark._jsc.hadoopConfiguration())
    context.rename(fs.makeQualified(new), fs.makeQualified(_fs(spark, path)[1]), array)


def _keep_only(spark: SparkSession, folder: str, used: set[str]) -> None:
    """Deletes the parts of versions under ``folder`` that no manifest in use names."""
    fs, where = _fs(spark, folder)
    for version in fs.listStatus(where):
        name = version.getPath().getName()
        if version.isDirectory() and name.startswith("v"):
            for part in fs.listStatus(version.getPath()):
                if f"{folder}/{name}/{part.getPath().getName()}" not in used:
                    fs.delete(part.getPath(), True)


def maintain(updates: DataFrame, index: MaintainedIndex, checkpoint: str, trigger: dict | None = None):
    """Start the stream that drives ``index``; ``trigger`` defaults to all that is available."""
    writer = updates.writeStream.foreachBatch(index).option("checkpointLocation", checkpoint)
    return writer.trigger(**(trigger or {"availableNow": True})).start()


def watch(request: RequestGraph, g: CapacityGraph, answers: list[tuple[int, DataFrame, DataFrame]]) -> Callable[[CellIndex, CellIndex, int], None]:
    """A standing request on one indexed shape: what each batch adds to and takes from its answer."""
    from ..operators.match import match

    def changed(before: CellIndex, after: CellIndex, batch_id: int) -> None:
        old, new = match({before.shape: before}, request, g=g), match({after.shape: after}, request, g=g)
        answers.append((batch_id, durable(new.exceptAll(old), "added"), durable(old.exceptAll(new), "gone")))

    return changed


def touching(updates: DataFrame, postings: DataFrame) -> DataFrame:
    """Stream with static: the fragments (n1..nk of ``postings``) that each update touches, as it arrives."""
    return updates.join(postings, "id").select("seq", "ts", "value", *[c for c in postings.columns if c not in ("id", "part")])


def asked_after(updates: DataFrame, requests: DataFrame, within: str = "1 hour", late: str = "1 day") -> DataFrame:
    """Stream with stream: request arrivals (req_id, id, asked) with the updates of their node in the time before.
    Watermarks on both sides and the bound on the gap let old state go."""
    u = updates.withWatermark("ts", late).select(F.col("id").alias("node"), "value", "ts", "seq")
    q = requests.withWatermark("asked", late)
    near = (F.col("node") == F.col("id")) & (F.col("ts") <= F.col("asked")) & (F.col("ts") > F.col("asked") - F.expr(f"INTERVAL {within}"))
    return q.join(u, near).select("req_id", "id", "asked", "value", "ts", "seq")


def parquet_sink(updates: DataFrame, path: str, checkpoint: str):
    """Exactly-once files: a batch that is replayed overwrites its own folder."""

    def write(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={batch_id}")

    return updates.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
