"""Line deduplication (DataFrame functions only).

Lines are exploded, normalised, hashed and counted by document; a frequent line
survives only in the largest ``doc_id`` that holds it, and every document is put
together again from the positions that stay.

Defined cases: a null or empty text is one empty line and never loses it; rows that
share a ``doc_id`` are one document when lines are counted, and each keeps or loses its
own lines; a row with a null ``doc_id`` counts as a document of its own but is never the
largest holder unless all are null, in which case the line stays; other columns pass
through, a clash with an output column is resolved in favour of the output.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import BLANKS, ascii_lower, durable, hash128, hidden, replaced

#: A key with more than this share of all repeated rows is hot: there are at most 1/share of them.
HOT_SHARE = 1 / 2000


def line_key(line: Column) -> Column:
    return ascii_lower(F.btrim(line, F.lit(BLANKS)))


def line_dedup(docs: DataFrame, text: str = "text", doc_id: str = "doc_id", min_chars: int = 40, min_docs: int = 5) -> DataFrame:
    """``docs`` with ``text`` reduced to the lines that stay, ``n_lines`` and ``n_dropped``.

    Three exchanges: per distinct line (16 bytes, count, largest id; combined on the
    map side), per line position against the frequent keys only, and the documents
    against their dropped positions. Keys that a large share of rows holds are
    joined by broadcast: at most 1/HOT_SHARE of them exist whatever the input; their
    rows then pass the shuffled join under keys of their own that meet nothing.
    Where ids repeat, the rows that share one are looked at once more, to take
    what they counted twice from the counts.
    """
    p = hidden(docs, "cm_")
    id_, hash_, text_ = F.col(f"`{doc_id}`"), f"{p}row", F.coalesce(F.col(f"`{text}`"), F.lit(""))
    base = docs.select(id_.alias(f"{p}id"), F.xxhash64(text_).alias(hash_), F.split(text_, "\n", -1).alias(f"{p}lines"))

    def keyed(rows: DataFrame, *others: str) -> DataFrame:
        h1, h2 = hash128(F.col(f"{p}key"))
        return rows.where(F.char_length(f"{p}key") >= min_chars).select(f"{p}id", *others, h1.alias(f"{p}h1"), h2.alias(f"{p}h2"))

    keys = [f"{p}h1", f"{p}h2"]
    distinct = base.select(f"{p}id", F.explode(F.array_distinct(F.transform(f"{p}lines", line_key))).alias(f"{p}key"))
    frequent = keyed(distinct).groupBy(*keys).agg(F.count("*").alias(f"{p}n"), F.max(f"{p}id").alias(f"{p}last")).where(F.col(f"{p}n") >= min_docs)
    frequent = durable(frequent, "lines")
    shared = durable(docs.select(id_.alias(f"{p}id")).where(id_.isNotNull()).groupBy(f"{p}id").count().where("count > 1").select(f"{p}id"), "ids")
    if not shared.isEmpty():
        again = keyed(distinct.join(shared, f"{p}id", "left_semi")).groupBy(f"{p}id", *keys).agg((F.count("*") - 1).alias(f"{p}over"))
        again = again.groupBy(*keys).agg(F.sum(f"{p}over").alias(f"{p}over"))
        left = F.col(f"{p}n") - F.coalesce(F.col(f"{p}over"), F.lit(0))
        frequent = durable(frequent.join(again, keys, "left").withColumn(f"{p}n", left).drop(f"{p}over").where(F.col(f"{p}n") >= min_docs), "lines")
    total = frequent.agg(F.sum(f"{p}n")).first()[0] or 0
    is_hot = F.col(f"{p}n") > F.lit(total * HOT_SHARE)
    hot = frequent.where(is_hot).select(*keys, F.col(f"{p}last").alias(f"{p}hot_last"), F.lit(True).alias(f"{p}hot"))
    cold = frequent.where(~is_hot).select(F.col(keys[0]).alias(f"{p}c1"), F.col(keys[1]).alias(f"{p}c2"), F.col(f"{p}last").alias(f"{p}cold_last"), F.lit(True).alias(f"{p}cold"))

    key = line_key(F.col(f"{p}line"))
    placed = base.select(f"{p}id", hash_, F.posexplode(f"{p}lines").alias(f"{p}pos", f"{p}line"))
    placed = keyed(placed.select(f"{p}id", hash_, f"{p}pos", key.alias(f"{p}key")), hash_, f"{p}pos")
    marked = placed.join(F.broadcast(hot), keys, "left")
    dealt = marked.withColumn(keys[0], F.when(F.col(f"{p}hot"), F.xxhash64(hash_, f"{p}pos")).otherwise(F.col(keys[0])))
    dealt = dealt.withColumn(keys[1], F.when(F.col(f"{p}hot").isNull(), F.col(keys[1])))
    met = dealt.join(cold.hint("merge"), (F.col(keys[0]) == F.col(f"{p}c1")) & (F.col(keys[1]) == F.col(f"{p}c2")), "left")
    last = F.when(F.col(f"{p}hot"), F.col(f"{p}hot_last")).otherwise(F.col(f"{p}cold_last"))
    dropped = (
        met.where((F.col(f"{p}hot") | F.col(f"{p}cold")) & ~F.col(f"{p}id").eqNullSafe(last))
        .groupBy(F.col(f"{p}id").alias(f"{p}did"), F.col(hash_).alias(f"{p}drow"))
        .agg(F.collect_set(f"{p}pos").alias(f"{p}gone"))
    )
    whole = docs.withColumn(hash_, F.xxhash64(text_))
    joined = whole.join(dropped, id_.eqNullSafe(F.col(f"{p}did")) & (F.col(hash_) == F.col(f"{p}drow")), "left")
    lines = F.split(text_, "\n", -1)
    stay = F.array_except(F.sequence(F.lit(0), F.size(f"{p}lines") - 1), F.col(f"{p}gone"))
    kept = F.array_join(F.transform(stay, lambda i: F.get(F.col(f"{p}lines"), i)), "\n")
    joined = joined.withColumn(f"{p}lines", F.when(F.col(f"{p}gone").isNotNull(), lines))
    out = replaced(
        joined,
        **{
            text: F.when(F.col(f"{p}gone").isNull(), text_).otherwise(kept),
            "n_lines": (F.char_length(text_) - F.char_length(F.replace(text_, F.lit("\n"), F.lit(""))) + 1).cast("long"),
            "n_dropped": F.coalesce(F.size(f"{p}gone"), F.lit(0)).cast("long"),
        },
    )
    return out.drop(*[c for c in out.columns if c.startswith(p)])
