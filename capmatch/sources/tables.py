"""Readers and writers: tables, edge lists, label traces, schema checks."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

EDGES = T.StructType([T.StructField("src", T.LongType()), T.StructField("dst", T.LongType())])


def table(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None, where: Column | str | None = None) -> DataFrame:
    """A Parquet table; the filter and the columns reach the scan."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    if where is not None:
        df = df.where(where)
    return df.select(*columns) if columns else df


def read_edges(spark: SparkSession, path: str, fmt: str, schema: T.StructType = EDGES) -> DataFrame:
    """An edge list as csv (with header), json, orc or parquet, with a declared schema."""
    reader = spark.read.schema(schema)
    return (reader.option("header", True) if fmt == "csv" else reader).format(fmt).load(path)


def write_edges(df: DataFrame, path: str, fmt: str) -> None:
    writer = df.write.mode("overwrite")
    (writer.option("header", True) if fmt == "csv" else writer).format(fmt).save(path)


def edge_list_text(spark: SparkSession, path: str) -> DataFrame:
    """Edge list text: two integers a line, ``#`` starts a comment; other lines are skipped."""
    part = F.split(F.trim(F.split("value", "#")[0]), "[\\s,]+")
    pairs = spark.read.text(path).select(*[F.get(part, F.lit(i)).try_cast("long").alias(c) for i, c in enumerate(("src", "dst"))])
    return pairs.where("src is not null and dst is not null")


def label_trace(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Free memory of nodes over time from ``events``: id, value in 0..1, ts, seq."""
    e = table(spark, sf_dir, "events", ["event_id", "user_id", "value", "ts"])
    return e.select(
        (F.col("user_id") * 10 + F.col("event_id") % 10).alias("id"),
        (1 - F.least(F.col("value"), F.lit(500.0)) / 500).alias("value"),
        F.col("ts").cast("timestamp_ntz").alias("ts"),
        F.col("event_id").alias("seq"),
    )


def require(df: DataFrame, schema: T.StructType) -> DataFrame:
    """``df`` with exactly the columns and types of ``schema``; a missing column is an error, a bad value null."""
    missing = [f.name for f in schema if f.name not in df.columns]
    if missing:
        raise ValueError(f"missing columns: {missing}")
    return df.select(*[F.col(f.name).try_cast(f.dataType).alias(f.name) for f in schema])
