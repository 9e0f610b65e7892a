"""Measures: comparison counts, times, index bytes, exactness."""

from __future__ import annotations

import threading
import time
import uuid
from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .operators import search
from .operators.cells import CellIndex
from .plans.decompose import request_fragments
from .plans.model import RequestGraph


def timed(run: Callable[[], object]) -> tuple[float, object]:
    start = time.perf_counter()
    out = run()
    return time.perf_counter() - start, out


def comparisons(indexes: dict, request: RequestGraph) -> dict[str, int]:
    """Label comparisons of scan, plain and skip, over all readings of all request fragments.

    One job a shape: the readings' digits, a small table, against the cells of the directory.
    """
    total, parts = {"scan": 0, "plain": 0, "skip": 0}, request_fragments(request, indexes)
    if any(op != "le" for needs in (*request.needs.values(), *request.edge_needs.values()) for op, _ in needs.values()):
        return _comparisons_one_by_one(indexes, request, parts)
    for shape in dict.fromkeys(f.shape for f in parts):
        ix: CellIndex = indexes[shape]
        readings = [search.digits(ix, search.needs_of(ix, request, names)) for f in parts if f.shape == shape for names in f.orientations()]
        asked = ix.table.sparkSession.createDataFrame([tuple(q) for q in readings], ", ".join(f"q{i + 1} int" for i in range(ix.d)))
        b, q = [F.col(f"b{i + 1}") for i in range(ix.d)], [F.col(f"q{i + 1}") for i in range(ix.d)]
        every = lambda test: reduce(lambda x, y: x & y, [v.isNull() | test(u, v) for u, v in zip(b, q, strict=True)])  # noqa: B023, E731
        used, ties = (reduce(lambda x, y: x + y, [F.coalesce(t.cast("int"), F.lit(0)) for t in ts]) for ts in ([v.isNotNull() for v in q], [u == v for u, v in zip(b, q, strict=True)]))
        part = every(lambda u, v: u >= v) & ~every(lambda u, v: u > v)
        met = ix.directory().join(F.broadcast(asked))
        sums = {"scan": F.col("n") * used, "plain": F.when(part, F.col("n") * used), "skip": F.when(part, F.col("n") * ties)}
        row = met.agg(*[F.coalesce(F.sum(v), F.lit(0)).cast("long").alias(k) for k, v in sums.items()]).first()
        for k in total:
            total[k] += row[k]
    return total


def _comparisons_one_by_one(indexes: dict, request: RequestGraph, parts: list) -> dict[str, int]:
    total = {"scan": 0, "plain": 0, "skip": 0}
    for f in parts:
        ix: CellIndex = indexes[f.shape]
        for names in f.orientations():
            r = search.count_comparisons(ix, search.needs_of(ix, request, names)).first()
            for k in total:
                total[k] += r[k]
    return total


def within(spark: SparkSession, seconds: float, run: Callable[[], object]) -> tuple[float, object] | None:
    """(seconds, result) of ``run``, or None when it took longer and its jobs were cancelled."""
    group = f"capmatch-{uuid.uuid4().hex}"
    spark.sparkContext.setJobGroup(group, "timed", interruptOnCancel=True)
    late = threading.Event()

    def stop() -> None:
        late.set()
        spark.sparkContext.cancelJobGroup(group)

    timer = threading.Timer(seconds, stop)
    timer.start()
    try:
        return timed(run)
    except Exception:
        if late.is_set():
            return None
        raise
    finally:
        timer.cancel()
        spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)


def ratio(counts: dict[str, int], to: str = "plain") -> float:
    return counts["skip"] / max(1, counts[to])


def index_bytes(spark: SparkSession, path: str) -> int:
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    return where.getFileSystem(spark._jsc.hadoopConfiguration()).getContentSummary(where).getLength()


def exactness(found: DataFrame, truth: DataFrame) -> dict[str, float]:
    """Recall and precision as multisets: both are 1.0 for every method here."""
    n, m = found.count(), truth.count()
    missed, wrong = truth.exceptAll(found).count(), found.exceptAll(truth).count()
    return {"recall": 1 - missed / m if m else 1.0, "precision": 1 - wrong / n if n else 1.0}


