"""Helpers shared by the corpus operators: table access, durable intermediates, skewed joins, and the exact
character classes of the query contracts."""

from __future__ import annotations

from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.storage import durable, spent

__all__ = ["BLANKS", "LOWER", "UPPER", "ascii_lower", "batch_bytes", "durable", "hash128", "held_out", "hidden", "let", "pieces", "replaced", "skew_join", "spent", "table"]

#: The ASCII blanks that separate words and are stripped from lines.
BLANKS = " \t\n\x0b\x0c\r"
UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
LOWER = "abcdefghijklmnopqrstuvwxyz"

def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def ascii_lower(text: Column) -> Column:
    """Lower-case A-Z only. Pure ASCII strings take the fast built-in."""
    return F.when(F.octet_length(text) == F.char_length(text), F.lower(text)).otherwise(F.translate(text, UPPER, LOWER))


def replaced(df: DataFrame, **columns: Column) -> DataFrame:
    """``df`` with these columns put last; an input column of the same name gives way."""
    gone = {c.lower() for c in columns}
    keep = [F.col(f"`{c}`") for c in df.columns if c.lower() not in gone]
    return df.select(*keep, *[v.alias(k) for k, v in columns.items()])


def hidden(df: DataFrame, prefix: str) -> str:
    """A prefix that no column of ``df`` starts with."""
    while any(c.lower().startswith(prefix.lower()) for c in df.columns):
        prefix = "_" + prefix
    return prefix


def hash128(col: Column) -> tuple[Column, Column]:
    """Two differently seeded 64-bit hashes: collisions stay negligible beyond 10^12 keys."""
    return F.xxhash64(col), F.xxhash64(F.lit(7), col)


#: A key is hot when it holds more than this share of all rows: at most 1/HOT_SHARE keys can.
HOT_SHARE = 1 / 2000


def skew_join(big: DataFrame, small: DataFrame, keys: list[str], weight: str, how: str = "inner") -> DataFrame:
    """``big`` joined with ``small`` (one row per key; ``weight``: how many rows of ``big`` have the key).

    Rows of hot keys are joined by broadcast, where their number doesn't matter; there
    are at most 1/HOT_SHARE such keys, whatever the input. The rest is shuffled.
    ``how`` is inner or left.
    """
    small = durable(small, "small")
    total = small.agg(F.sum(weight)).first()[0] or 0
    is_hot = F.col(weight) > F.lit(total * HOT_SHARE)
    hot, cold = small.where(is_hot), small.where(~is_hot)
    head = F.broadcast(hot.select(*keys))
    return big.join(F.broadcast(hot), keys).unionByName(big.join(head, keys, "left_anti").join(cold.hint("merge"), keys, how))


def let(value: Column, body) -> Column:
    """``body(v)`` with ``v`` bound to ``value``, which is evaluated once even if ``body`` uses it inside lambdas."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def pieces(*columns, rows: int = 250):
    """Values of Arrow columns, a few hundred rows at a time, so that long texts are not all held as objects."""
    for at in range(0, len(columns[0]), rows):
        yield from zip(*[c.slice(at, rows).to_pylist() for c in columns], strict=True)


@contextmanager
def batch_bytes(spark: SparkSession, most: int) -> Iterator[None]:
    """What runs within gets Arrow batches that end at ``most`` bytes and a row, or sooner if the session says so: rows
    alone don't bound them, and each is held by the JVM, outside its heap, and by the Python worker."""
    key = "spark.sql.execution.arrow.maxBytesPerBatch"
    before = spark.conf.get(key)
    limit = spark._jvm.org.apache.spark.network.util.JavaUtils.byteStringAsBytes(before)
    spark.conf.set(key, min(limit, most) if limit > 0 else most)
    try:
        yield
    finally:
        spark.conf.set(key, before)


def held_out(doc_id: Column, mod: int, rest: int) -> Column:
    """crc32 of the id written as text, modulo ``mod``, equals ``rest``; a null id counts as the empty text."""
    return (F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")) % mod) == rest
