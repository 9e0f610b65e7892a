"""The corpus pipeline: five stages over ``documents``, each written as Parquet and read again for the next.

Stages take (spark, docs, sf_dir). All but the last return the columns of documents;
the last adds the mix. ``run`` applies them to the documents of ``sf_dir``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from capmatch.llm import decontaminate, jaccard_join, line_dedup, mixing, quality_rules
from capmatch.llm.common import durable, table


def rule_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose posterior of being good reaches 0.5."""
    return quality_rules.quality_filter(docs)


def dedup_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Frequent lines stay in one document only; ``n_chars`` follows the text. Other columns are put aside meanwhile, so
    that none of the operator's own columns takes their name."""
    aside = {c: f"aside_{k}" for k, c in enumerate(docs.columns) if c not in ("doc_id", "text")}
    done = line_dedup.line_dedup(docs.select("doc_id", "text", *[F.col(f"`{c}`").alias(v) for c, v in aside.items()]))
    return _recounted(done.select("doc_id", "text", *[F.col(v).alias(c) for c, v in aside.items()]), docs.columns)


def one_per_group(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each component of near copies (five words, 0.8) the document with the smallest id. Rows that share an id are
    one document: they stay or go together, but rows with the same id and text stay once. Documents without an id stay."""
    found = jaccard_join.jaccard_components(docs.select("doc_id", "text"), k=5, percent=80)
    found = found.groupBy("doc_id").agg(F.max(F.col("component_id") != F.col("doc_id")).alias("gone"), F.count("*").alias("rows"))
    found = durable(found.where("doc_id is not null and (gone or rows > 1)"), "judged")
    left = docs.join(found.where("gone").select("doc_id"), "doc_id", "left_anti")
    shared = found.where("rows > 1 and not gone").select("doc_id")
    if not shared.isEmpty():
        left = left.join(shared, "doc_id", "left_anti").unionByName(left.join(shared, "doc_id", "left_semi").dropDuplicates(["doc_id", "text"]))
    return left.select(*[F.col(f"`{c}`") for c in docs.columns])


def without_benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Passages of benchmark items are cut out; a document that is mostly such passages goes."""
    return _recounted(decontaminate.decontaminate(docs, table(spark, sf_dir, "benchmark")), docs.columns)


MIXED = ("size", "source_size", "target", "taken", "position", "positions")


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents that the mix takes, in training order, with size, target, words taken, position of the
    first copy and ``positions`` of all copies. Null and repeated ids are kept, each row once; an input column with
    the name of one of these gives way."""
    mixed = mixing.mix(docs).where("taken > 0")
    keep = [c for c in docs.columns if c.lower() not in MIXED]
    return mixed.select(*[F.col(f"`{c}`") for c in keep], *MIXED)


def _recounted(rows: DataFrame, columns: list[str]) -> DataFrame:
    if "n_chars" in columns:
        rows = rows.withColumn("n_chars", F.char_length("text").cast("long"))
    return rows.select(*[F.col(f"`{c}`") for c in columns])


STAGES = [
    ("quality_rules", rule_quality),
    ("line_dedup", dedup_lines),
    ("jaccard_join", one_per_group),
    ("decontamination", without_benchmark),
    ("mixing", mix_sources),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for k, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k + 1 < len(STAGES):
            docs = durable(docs, name)
    return docs


#: Expectation-maximisation and the set join have no SQL form; the tests hold every stage against a brute-force version.
ORACLE_SQL = None
