"""Quality classifier by compression.

Two zstandard dictionaries are built from good and from bad labelled text. Every text
is cut into short blocks (all of it), each block is compressed against either
dictionary, and the difference of the summed sizes, divided by their sum, says which
class the text resembles. A logistic curve of this one number, fitted on labelled rows
that the dictionaries haven't seen, makes it a probability.

Defined cases: a null or empty text has no size to compare and scores the share of
label 1 among the rows of the curve; labels that repeat a document count once each; with no labelled rows of a class every score is the share
of label 1 (0.5 if there is none); repeated rows score alike; other columns pass
through unless an output has their name.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..shipping import ship
from .common import hidden, pieces, replaced

#: Bytes compressed at a time: short, so that a text's repeats of itself don't outweigh the dictionaries.
BLOCK = 128
#: Bounds of the labelled sample: blocks per class for the dictionary, rows for the calibration, bytes of a dictionary.
DICTIONARY_BLOCKS, CALIBRATION_ROWS, DICTIONARY_BYTES = 20_000, 12_000, 16_384
LEVEL = 3
#: Differences are a few hundredths; scaled so that the ridge of the fit is mild.
SCALE = 20.0


def blocks(text: bytes, size: int = BLOCK) -> list[bytes]:
    return [text[i : i + size] for i in range(0, len(text), size)]


def build_dictionary(samples: list[bytes]) -> bytes:
    """A trained dictionary; where the samples are too few to train on, their plain bytes."""
    try:
        if sum(map(len, samples)) < 4 * DICTIONARY_BYTES:
            raise zstandard.ZstdError("too little text")
        return zstandard.train_dictionary(DICTIONARY_BYTES, samples).as_bytes()
    except zstandard.ZstdError:
        return b"".join(samples)[-DICTIONARY_BYTES:]


@dataclass
class CompressionModel:
    """``curve``: intercept and slope over the scaled difference; ``share``: of label 1."""

    good: bytes
    bad: bytes
    curve: tuple[float, float] = (0.0, 0.0)
    share: float = 0.5
    _made: tuple | None = field(default=None, repr=False)

    def __getstate__(self):
        return self.__dict__ | {"_made": None}

    def difference(self, text: bytes | None) -> float | None:
        """(size against bad - size against good) / their sum; None for an empty text."""
        if not text:
            return None
        if self._made is None:
            plain = {"write_content_size": False, "write_checksum": False}
            self._made = tuple(
                zstandard.ZstdCompressor(LEVEL, dict_data=zstandard.ZstdCompressionDict(d), write_dict_id=False, **plain) if d else zstandard.ZstdCompressor(LEVEL, **plain)
                for d in (self.good, self.bad)
            )
        a, b = (sum(len(c.compress(x)) for x in blocks(text)) for c in self._made)
        return (b - a) / (a + b)


def fit_curve(difference: np.ndarray, label: np.ndarray, rounds: int = 50) -> tuple[float, float]:
    """Logistic regression with a small ridge, by Newton's method."""
    x, w = np.stack([np.ones(len(difference)), SCALE * difference], 1), np.zeros(2)
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        step = np.linalg.solve((x * (p * (1 - p))[:, None]).T @ x + 0.1 * np.eye(2), x.T @ (label - p) - 0.1 * w)
        w = w + step
        if np.abs(step).max() < 1e-9:
            break
    return tuple(w.tolist())


def _difference_udf(shared):
    @F.arrow_udf("double")
    def difference(text: pa.Array) -> pa.Array:
        return pa.array([shared.value.difference(body) for (body,) in pieces(text)], pa.float64())

    return difference


def labelled_sample(docs: DataFrame, labels: DataFrame, label: str, train: Column, rows: int, doc_id: str = "doc_id", text: str = "text", seed: int = 5) -> DataFrame:
    """(body, label) of at most ``rows`` training rows: those with the smallest hashes of their id.

    ``train`` is a condition over ``id``. The chosen ids are at most ``rows``, so they are broadcast.
    """
    chosen = labels.select(F.col(f"`{doc_id}`").alias("id"), F.col(f"`{label}`").cast("int").alias("label")).where(train & F.col("label").isin(0, 1) & F.col("id").isNotNull())
    chosen = chosen.orderBy(F.xxhash64(F.lit(seed), "id"), "id", "label").limit(rows)
    texts = docs.select(F.col(f"`{doc_id}`").alias("id"), F.col(f"`{text}`").alias("body"))
    return texts.join(F.broadcast(chosen), "id").select("id", "body", "label")


def fit_quality(docs: DataFrame, labels: DataFrame, train: Column, doc_id: str = "doc_id", text: str = "text") -> CompressionModel:
    """Dictionaries from one half of a bounded labelled sample, the curve from the other half."""
    ship(docs.sparkSession)
    sc = docs.sparkSession.sparkContext
    sample = labelled_sample(docs, labels, "quality", train, CALIBRATION_ROWS, doc_id, text).where("body is not null and body <> ''")
    half = F.pmod(F.xxhash64(F.lit(9), "id"), F.lit(2))
    at = F.explode(F.sequence(F.lit(0), ((F.octet_length("body") - 1) / F.lit(BLOCK)).cast("int")))
    cut = sample.where(half == 0).select("id", "label", F.col("body").cast("binary").alias("b"), at.alias("at"))
    cut = cut.select("id", "at", "label", F.substring("b", F.col("at") * BLOCK + 1, F.lit(BLOCK)).alias("b"))
    made = {}
    for label in (0, 1):
        chosen = cut.where(F.col("label") == label).orderBy(F.xxhash64("id", "at"), "id", "at").limit(DICTIONARY_BLOCKS).collect()
        made[label] = build_dictionary([bytes(r["b"]) for r in chosen])
    model = CompressionModel(made[1], made[0])
    d = _difference_udf(sc.broadcast(model))(F.col("body").cast("binary"))
    rows = sorted((r["d"], r["label"]) for r in sample.where(half == 1).select("label", d.alias("d")).collect())
    if rows:
        model.share = (sum(y for _, y in rows) + 1) / (len(rows) + 2)
    if len({y for _, y in rows}) == 2:
        model.curve = fit_curve(np.array([x for x, _ in rows]), np.array([y for _, y in rows], dtype=float))
    return model


def quality_score(docs: DataFrame, model: CompressionModel, text: str = "text", threshold: float = 0.3) -> DataFrame:
    """``docs`` with score, predicted and the normalised difference (null for an empty text)."""
    ship(docs.sparkSession)
    p = hidden(docs, "cm_")
    shared = docs.sparkSession.sparkContext.broadcast(model)
    rows = docs.withColumn(f"{p}d", _difference_udf(shared)(F.col(f"`{text}`").cast("binary")))
    known = 1 / (1 + F.exp(-(F.lit(model.curve[0]) + F.lit(SCALE * model.curve[1]) * F.col(f"{p}d"))))
    score = F.coalesce(known, F.lit(model.share)) if model.curve != (0.0, 0.0) else F.lit(model.share)
    out = replaced(rows, score=score, predicted=(score >= threshold).cast("int"), difference=F.col(f"{p}d"))
    return out.drop(f"{p}d")
