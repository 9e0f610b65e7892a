"""Nearest neighbours of unit vectors over all pairs, by blocks of dot products."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..shipping import ship

#: Rows and columns of a block of products.
ROWS, COLUMNS = 256, 2_048


def slack(d: int) -> float:
    """What the block's products, in single precision, of two pairs may differ by from those summed in order, twice over:
    one of unit vectors is off by (d + 2) half units at most."""
    return 4 * (d + 4) * 2.0**-24


def _first_copies(ids: np.ndarray, e: np.ndarray, k: int) -> np.ndarray:
    """Places of the k + 1 least ids of each vector: any other copy has k equal ones before it in every list."""
    group = np.unique(e, axis=0, return_inverse=True)[1].ravel()
    order = np.lexsort((ids, group))
    starts = np.r_[True, group[order][1:] != group[order][:-1]]
    place = np.arange(len(order)) - np.maximum.accumulate(np.where(starts, np.arange(len(order)), 0))
    return order[place <= k]


def closest(ids: np.ndarray, e: np.ndarray, others: np.ndarray, oe: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(id, other, dot) of at least the k largest products of each row and all that tie with them; dots are summed in order."""
    narrow, wide = e.astype(np.float32), slack(e.shape[1])
    top, parts = np.full((len(ids), k), -np.inf, dtype=np.float32), []
    for at in range(0, len(others), COLUMNS):
        block = narrow @ oe[at : at + COLUMNS].astype(np.float32).T
        own = np.isin(others[at : at + COLUMNS], ids).nonzero()[0]
        r, c = np.equal.outer(ids, others[at + own]).nonzero()
        block[r, own[c]] = -np.inf
        if not at:
            top = -np.partition(-np.hstack([top, block]), k - 1, axis=1)[:, :k]
        r, c = np.nonzero(block >= np.maximum(top.min(axis=1) - wide, -2)[:, None])
        near = block[r, c]
        parts.append((r, c + at, near))
        if at:
            row, value = np.r_[np.repeat(np.arange(len(ids)), k), r], np.r_[top.ravel(), near]
            order = np.lexsort((-value, row))
            first = np.searchsorted(row[order], np.arange(len(ids)))
            top = value[order][first[:, None] + np.arange(k)]
    r, c, near = (np.concatenate(x) for x in zip(*parts, strict=True)) if parts else (np.empty(0, int),) * 3
    keep = near >= (top.min(axis=1) - wide)[r]
    r, c = r[keep], c[keep]
    dot = np.zeros(len(r))
    for j in range(e.shape[1]):
        dot += e[r, j] * oe[c, j]
    return ids[r], others[c], dot


def nearest(vectors: DataFrame, k: int) -> DataFrame:
    """(src, dst): the k others with the largest dot product, rounded to 12 places, least ids first among equals. Rows are
    (id, e) with unit vectors, nulls nearest to nothing. All vectors are broadcast; k + 1 of equal ones are compared."""
    spark = vectors.sparkSession
    ship(spark)
    held = vectors.where("e is not null").select("id", "e").toArrow()
    ids = held["id"].to_numpy()
    e = held["e"].combine_chunks().flatten().to_numpy().reshape(len(ids), -1)
    first = _first_copies(ids, e, k)
    shared = spark.sparkContext.broadcast((ids[first], e[first]))

    def search(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        others, oe = shared.value
        for batch in batches:
            for at in range(0, batch.num_rows, ROWS):
                part = batch.slice(at, ROWS)
                own = part.column("e").flatten().to_numpy().reshape(part.num_rows, -1)
                found = closest(part.column("id").to_numpy(), own, others, oe, k)
                yield pa.RecordBatch.from_arrays([pa.array(x) for x in found], names=["src", "dst", "dot"])

    sources = vectors.where("e is not null").select("id", "e").repartition(spark.sparkContext.defaultParallelism, "id")
    found = sources.mapInArrow(search, "src bigint, dst bigint, dot double")
    place = F.row_number().over(W.partitionBy("src").orderBy(F.desc(F.round("dot", 12)), "dst"))
    return found.withColumn("place", place).where(F.col("place") <= k).select("src", "dst")
