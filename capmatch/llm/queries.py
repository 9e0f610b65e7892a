"""The corpus queries of ``__spark_entry__``: each applies one operator, with production parameters, to whole tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import compression, decontaminate, jaccard_join, licences, line_dedup, mixing, pii, quality_rules, toxicity, url_filter
from .common import held_out, table


def op1_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = licences.license_scan(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return out.select("doc_id", "license", F.round("dice", 9).alias("dice"), "license_unit", "n_licenses")


def op2_compression_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, held = table(spark, sf_dir, "documents").select("doc_id", "text"), held_out(F.col("doc_id"), 5, 0)
    model = compression.fit_quality(docs, table(spark, sf_dir, "labels"), ~held_out(F.col("id"), 5, 0))
    return compression.quality_score(docs, model).select("doc_id", held.alias("held_out"), "score", "predicted", "difference")


def op3_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = quality_rules.quality_rules(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return out.select("doc_id", *quality_rules.FEATURES[:5], "base_failed", "kept", "quality", "votes")


def op4_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = line_dedup.line_dedup(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return out.select("doc_id", "n_lines", "n_dropped", F.sha2("text", 256).alias("kept_sha256"))


def op5_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_join.jaccard_components(table(spark, sf_dir, "documents").select("doc_id", "text"))


def op6_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = mixing.mix(table(spark, sf_dir, "documents").select("doc_id", "text", "source"))
    return out.select("doc_id", "size", "source_size", "target", "taken", "source", "position", "positions")


def op7_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = pii.pii_spans(table(spark, sf_dir, "documents").select("doc_id", "text"))
    counts = [pii.count_of(F.col("pii"), k).alias(f"n_{k}") for k in ("email", "ip", "card", "phone")]
    return out.select("doc_id", *counts, pii.base_digest(F.col("pii")).alias("base_sha256"), pii.span_text(F.col("pii")).alias("spans"))


def op8_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return decontaminate.contamination(docs, table(spark, sf_dir, "benchmark")).drop("text")


def op9_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = url_filter.url_filter(table(spark, sf_dir, "pages").select("page_id", "url", "html"))
    return out.select("page_id", "host", "path", "rule", "verdict", F.round("odds", 6).alias("odds"))


def op10_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, held = table(spark, sf_dir, "documents").select("doc_id", "text"), held_out(F.col("doc_id"), 3, 1)
    model = toxicity.fit_toxicity(docs, table(spark, sf_dir, "labels"), ~held_out(F.col("id"), 3, 1))
    return toxicity.toxicity_score(docs, model).select("doc_id", held.alias("held_out"), "score", "predicted")


def base_op3(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Of the quality rules what SQL can say: the measures and the base verdict."""
    return op3_quality_rules(spark, sf_dir).drop("kept", "quality", "votes")


def base_op6(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Of the mix: sizes and targets."""
    return op6_mixing(spark, sf_dir).select("doc_id", "size", "source_size", F.round("target", 6).alias("target"))


def base_op9(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Of the URL filter: hosts, paths and rules; the verdict where a rule gives it."""
    out = op9_url_filter(spark, sf_dir)
    return out.select("page_id", "host", "path", "rule", F.when(F.col("rule").isNotNull(), F.col("verdict")).alias("ruled"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_license_scan": op1_license_scan,
        "op2_compression_quality": op2_compression_quality,
        "op3_quality_rules": op3_quality_rules,
        "op4_line_dedup": op4_line_dedup,
        "op5_jaccard_join": op5_jaccard_join,
        "op6_mixing": op6_mixing,
        "op7_pii": op7_pii,
        "op8_decontaminate": op8_decontaminate,
        "op9_url_filter": op9_url_filter,
        "op10_toxicity": op10_toxicity,
        "base_op3_quality_rules": base_op3,
        "base_op6_mixing": base_op6,
        "base_op9_url_filter": base_op9,
    }


def oracle_sql() -> dict[str, str]:
    from .oracles import ORACLES

    return dict(ORACLES)
