"""Durable intermediates and index files in the folder that all executors share."""

from __future__ import annotations

import atexit
import gc
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_scratch: list[tuple[SparkSession, str]] = []


def shared_dir(spark: SparkSession) -> str:
    """``spark.checkpoint.dir`` of the session. Only a local session without one gets a temporary folder."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if found:
        return found
    master = spark.sparkContext.master
    if not master.startswith("local") or master.startswith("local-cluster"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
    spark.sparkContext.setCheckpointDir("file://" + tempfile.mkdtemp(prefix="capmatch-"))
    return spark.sparkContext.getCheckpointDir()


def scratch_path(spark: SparkSession, label: str) -> str:
    """A new path in the shared folder, removed when the driver exits."""
    path = f"{shared_dir(spark).rstrip('/')}/capmatch-{label}-{uuid.uuid4().hex}"
    if not _scratch:
        atexit.register(_remove_scratch)
    _scratch.append((spark, path))
    return path


def durable(df: DataFrame, label: str, partition_by: list[str] | None = None) -> DataFrame:
    """Write once as Parquet and read back: cuts lineage like checkpoint(), but columnar, compressed and prunable,
    and it outlives lost executors."""
    path = scratch_path(df.sparkSession, label)
    (df.write.partitionBy(*partition_by) if partition_by else df.write).parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._scratch_path = path
    return out


def spent(*frames: DataFrame) -> None:
    """Deletes the tables behind frames that ``durable`` returned and that nothing reads any more. Shuffle files go when
    the driver's collector finds their plans dead, so it is asked to look."""
    for df in frames:
        delete(df.sparkSession, df._scratch_path)
        _scratch.remove((df.sparkSession, df._scratch_path))
    if frames:
        gc.collect()
        frames[0].sparkSession._jvm.System.gc()


def delete(spark: SparkSession, path: str) -> None:
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)


def _remove_scratch() -> None:
    for spark, path in _scratch:
        try:
            delete(spark, path)
        except Exception:  # the session has ended before us; the folder is scratch space
            return
