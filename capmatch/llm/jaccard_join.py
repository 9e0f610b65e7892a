"""N-gram Jaccard join with a token-group matrix.

Documents are sets of hashed word shingles. Equal sets are one class. Classes whose
min-hashes agree are verified against one centre each, and every class joins the group of
the centre that it is most like, verified or not: a group is a neighbourhood, near copies
and near misses together. The token-group matrix holds the union of each group's prefix
tokens; a class is counted against the groups that share its prefix tokens (its own: those
that another member has), the count bounds the overlap with any member, and only groups
that can still reach the threshold are opened and verified on whole sets. Whatever the
min-hashes missed is found here, so the result is exact. Rows stay linear in a large group:
a class opens groups, not members, and of the links between two chunks only a spanning
forest is returned, which is all that components need.

Prefixes: two sets with similarity t or more share one of the n - ceil(t n) + 1 first
tokens of either in any common order. The order puts widely used tokens last, so that
a passage which many documents share does not bring them together.

Hot spots: a target with many queries is verified in chunks, a token that many classes
hold is dealt to several tasks, and sets that were verified are deleted before the next
are built. Batches for the Python workers are bounded in bytes, whatever the texts' lengths.

Defined cases: a null or empty text has no shingle and is its own component; a null id
has no component; rows that share an id count as one document with the links of both
texts; ties fall to the smaller id; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..operators.components import components
from ..shipping import ship
from .common import batch_bytes, durable, skew_join, spent

SKETCH = 8
#: Equal min-hashes from which a class is verified against a centre, and from which it may join the centre's group.
LINKED, ALIKE = 4, 3
#: Tokens put last in the order by their own frequency: bound of what is broadcast, and the least count that matters.
COMMON_TOKENS, COMMON_FROM = 250_000, 16
#: Shingles of the sets that one verification task holds on either side.
CHUNK_SHINGLES = 100_000
#: Short sets: a side of more rows than this is cut all the same, into SHORT_CHUNKS at most.
CHUNK_ROWS, SHORT_CHUNKS = 64, 16
#: A token of more classes than this, and than one class in HOT_PART, is dealt to several tasks.
HOT_CLASSES, HOT_PART = 1024, 2000
#: Texts and sets go to the Python workers in batches of so many bytes.
BATCH_BYTES = 4 << 20

_LOWER = bytes(b + 32 if 65 <= b <= 90 else b for b in range(256))
_MIX = (np.uint64(0x9E3779B97F4A7C15), np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB))
_SEEDS = np.arange(1, SKETCH + 1, dtype=np.uint64) * np.uint64(0xD1B54A32D192ED03)


class _WordHashes(dict):
    """Hash of each word, kept while a partition is read."""

    def __missing__(self, word: bytes) -> int:
        if len(self) > 100_000:
            self.clear()
        h = self[word] = xxhash.xxh3_64_intdigest(word)
        return h


def _finished(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(30))) * _MIX[1]
    h = (h ^ (h >> np.uint64(27))) * _MIX[2]
    return h ^ (h >> np.uint64(31))


def shingle_set(text: bytes | None, k: int, hashes: dict[bytes, int]) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the k-word shingles; of the whole sequence if it has fewer words."""
    words = (text or b"").translate(_LOWER).split()
    n = len(words)
    if not n:
        return np.empty(0, dtype=np.uint64)
    ids = np.fromiter(map(hashes.__getitem__, words), dtype=np.uint64, count=n)
    k, short = (k, 0) if n >= k else (n, n)
    key = ids[: n - k + 1] + np.uint64(short)
    for j in range(1, k):
        key = (key ^ (key >> np.uint64(29))) * _MIX[0] + ids[j : n - k + 1 + j]
    return np.unique(_finished(key))


def _sets(batches: Iterator[pa.RecordBatch], k: int) -> Iterator[tuple[pa.RecordBatch, list[np.ndarray]]]:
    hashes = _WordHashes()
    for batch in batches:
        for at in range(0, batch.num_rows, 250):
            part = batch.slice(at, 250)
            yield part, [shingle_set(x, k, hashes) for x in part.column("body").to_pylist()]


def _signed(values) -> pa.Array:
    return pa.array(np.asarray(values, dtype=np.uint64).view(np.int64))


def _lists(arrays: list[np.ndarray]) -> pa.Array:
    offsets = np.concatenate(([0], np.cumsum([len(a) for a in arrays]))).astype(np.int32)
    flat = np.concatenate([*arrays, np.empty(0, dtype=np.uint64)]).astype(np.uint64).view(np.int64)
    return pa.ListArray.from_arrays(pa.array(offsets), pa.array(flat))


SKETCHES = "common boolean, id bigint, n bigint, k1 bigint, k2 bigint, sketch array<bigint>"


def _sketch_rows(k: int):
    """Per row: size, two sums that tell sets apart, min-hashes. Per 5,000 rows (a million shingles) at most also the tokens that
    occur in two sets or more, with their counts; a token used widely does so in many places."""

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = ["common", "id", "n", "k1", "k2", "sketch"]
        held: list[np.ndarray] = []

        def counted() -> Iterator[pa.RecordBatch]:
            token, n = np.unique(np.concatenate(held), return_counts=True)
            token, n = token[n > 1], n[n > 1]
            none = pa.nulls(len(n), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array(np.ones(len(n), dtype=bool)), _signed(token), pa.array(n.astype(np.int64)), none, none, pa.nulls(len(n), pa.list_(pa.int64()))], names)
            held.clear()

        for part, sets in _sets(batches, k):
            mixed = [_finished(s + _MIX[0]) for s in sets]
            k1, k2 = [s.sum(dtype=np.uint64) for s in sets], [m.sum(dtype=np.uint64) for m in mixed]
            sketch = [np.array([_finished(s ^ seed).min() for seed in _SEEDS], dtype=np.uint64) if len(s) else s for s in sets]
            size = pa.array(np.array([len(s) for s in sets], dtype=np.int64))
            yield pa.RecordBatch.from_arrays([pa.array(np.zeros(len(sets), dtype=bool)), part.column("id"), size, _signed(k1), _signed(k2), _lists(sketch)], names)
            fresh = {(int(a), int(b)): s for a, b, s in zip(k1, k2, sets, strict=True)}  # copies don't make a token common
            held += fresh.values()
            if len(held) >= 5000 or sum(map(len, held)) > 1_000_000:
                yield from counted()
        if held:
            yield from counted()

    return rows


def _common_tokens(counted: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """Sorted tokens with the class of their count (its logarithm): those above a power of two at which
    COMMON_TOKENS of them or fewer are left."""
    totals = durable(counted.groupBy("id").agg(F.sum("n").alias("n")).where(F.col("n") >= COMMON_FROM), "tokens")
    level = F.floor(F.log2("n")).cast("int").alias("level")
    hist = dict(totals.groupBy(level).count().collect())
    least, total = max(hist, default=0) + 1, 0
    for at in sorted(hist, reverse=True):
        total += hist[at]
        if total > COMMON_TOKENS:
            break
        least = at
    rows = totals.select("id", level).where(F.col("level") >= least).toArrow()
    token = np.asarray(rows["id"].to_numpy(), dtype=np.int64).view(np.uint64)
    order = np.argsort(token)
    return token[order], np.asarray(rows["level"].to_numpy(), dtype=np.uint64)[order]


def _prefix_rows(k: int, percent: int, shared, hot_level: int):
    """Per row with shingles: its prefix in the common order, into how many tasks each token's classes are dealt, and how
    many common tokens the prefix ends with."""

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        common, level = shared.value
        for part, sets in _sets(batches, k):
            ids, n, common_last, prefix, deals = [], [], [], [], []
            for i, s in zip(part.column("id").to_pylist(), sets, strict=True):
                if not len(s):
                    continue
                place = s >> np.uint64(6)
                if len(common):
                    at = np.minimum(np.searchsorted(common, s), len(common) - 1)
                    place = place + (np.where(common[at] == s, level[at], np.uint64(0)) << np.uint64(58))
                p = len(s) - -(-percent * len(s) // 100) + 1
                first = np.argsort(place, kind="stable")[:p]
                at_level = (place[first] >> np.uint64(58)).astype(np.int64)
                ids.append(i)
                n.append(len(s))
                common_last.append(int((at_level > 0).sum()))
                prefix.append(s[first])
                deals.append(np.uint64(1) << np.maximum(at_level - hot_level, 0).astype(np.uint64))
            arrays = [pa.array(ids, pa.int64()), pa.array(n, pa.int64()), pa.array(common_last, pa.int32()), _lists(prefix), _lists(deals)]
            yield pa.RecordBatch.from_arrays(arrays, ["id", "n", "n_common", "prefix", "deals"])

    return rows


def _set_rows(k: int):
    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part, sets in _sets(batches, k):
            size = pa.array(np.array([len(s) for s in sets], dtype=np.int64))
            yield pa.RecordBatch.from_arrays([part.column("id"), size, _lists(sets)], ["id", "n", "set"])

    return rows


def _verified(percent: int):
    """Links between the queries and the members of one target: a spanning forest of them. A member that a query is
    connected with already isn't compared with it."""

    def links(queries: pa.Table, members: pa.Table) -> pa.Table:
        found_q, found_x = [], []
        if queries.num_rows and members.num_rows:
            sets = members["set"].combine_chunks()
            x, size = members["id"].to_numpy(), np.diff(sets.offsets.to_numpy())
            flat = sets.flatten().to_numpy().view(np.uint64)
            label, place = np.arange(len(x)), {int(v): i for i, v in enumerate(x)}
            for q, own in zip(queries["id"].to_pylist(), queries["set"].combine_chunks(), strict=True):
                s = own.values.to_numpy(zero_copy_only=False).view(np.uint64)
                at = place.get(q)
                todo = (100 * size >= percent * len(s)) & (percent * size <= 100 * len(s))
                if at is not None:
                    todo &= label != label[at]
                if not todo.any():
                    continue
                n, elements = size[todo], flat if todo.all() else flat[np.repeat(todo, size)]
                near = np.minimum(np.searchsorted(s, elements), len(s) - 1)
                shared = np.add.reduceat((s[near] == elements).astype(np.int64), np.cumsum(n) - n)
                hit = np.flatnonzero(todo)[100 * shared >= percent * (len(s) + n - shared)]
                joined, first = np.unique(label[hit], return_index=True)
                found_q += [q] * len(first)
                found_x += x[hit[first]].tolist()
                if len(joined):
                    label[np.isin(label, joined)] = label[at] if at is not None else joined[0]
        return pa.table({"q": pa.array(found_q, pa.int64()), "x": pa.array(found_x, pa.int64())})

    return links


def shuffled(side: DataFrame) -> DataFrame:
    """A side that grows with the corpus: joined by a shuffle at every size, so plans behave alike on small inputs."""
    return side.hint("merge")


def _verify(wanted: DataFrame, members: DataFrame, docs: DataFrame, k: int, percent: int) -> DataFrame:
    """Links (q, x) among ``wanted`` (q, t) and ``members`` (t, x), on whole sets, as a written table: those
    that connect what is linked.

    Each side of a target is cut into chunks of CHUNK_SHINGLES by a hash of the id, and
    every chunk of one side meets every chunk of the other: a large target is spread
    over tasks and no task holds more than two chunks. Only the ids that take part have
    their sets built.
    """
    needed = wanted.select(F.col("q").alias("id")).unionByName(members.select(F.col("x").alias("id"))).distinct()
    sets = docs.join(shuffled(needed), "id", "left_semi").mapInArrow(_set_rows(k), "id bigint, n bigint, set array<bigint>")
    sets = durable(sets, "sets")

    def side(rows: DataFrame, name: str) -> tuple[DataFrame, DataFrame]:
        sized = rows.join(sets.select(F.col("id").alias(name), "n"), name)
        by_rows = F.least(F.ceil(F.count("*") / CHUNK_ROWS), F.lit(SHORT_CHUNKS))
        return sized, sized.groupBy("t").agg(F.greatest(F.ceil(F.sum("n") / CHUNK_SHINGLES), by_rows).cast("int").alias(f"{name}_chunks"))

    left, left_n = side(wanted, "q")
    right, right_n = side(members, "x")
    grid = durable(left_n.join(right_n, "t"), "grid")
    spread = lambda n: F.explode(F.sequence(F.lit(0), F.col(n) - 1))
    own = lambda name: F.pmod(F.xxhash64(name), F.col(f"{name}_chunks")).cast("int")
    left = durable(left.join(grid, "t").select("t", own("q").alias("i"), spread("x_chunks").alias("j"), F.col("q").alias("id")), "queries")
    right = durable(right.join(grid, "t").select("t", spread("q_chunks").alias("i"), own("x").alias("j"), F.col("x").alias("id")), "targets")
    renamed = sets.select(F.col("id").alias("id"), F.col("set").alias("set"))
    both = left.join(shuffled(sets.drop("n")), "id").groupBy("t", "i", "j").cogroup(right.join(shuffled(renamed), "id").groupBy("t", "i", "j"))
    links = durable(both.applyInArrow(_verified(percent), "q bigint, x bigint"), "links")
    spent(sets, grid, left, right)
    return links


def _compatible(n: Column, low: Column, high: Column, percent: int) -> Column:
    return (100 * high >= percent * n) & (percent * low <= 100 * n)


def _overlap(a: Column, b: Column, percent: int) -> Column:
    """The least overlap of sets of these sizes that reaches the threshold."""
    return F.ceil(percent * (a + b) / F.lit(100 + percent))


def jaccard_components(docs: DataFrame, text: str = "text", doc_id: str = "doc_id", k: int = 4, percent: int = 85) -> DataFrame:
    """One row per row of ``docs``: its id, n_shingles, component_id and copies (rows with its very set)."""
    with batch_bytes(docs.sparkSession, BATCH_BYTES):  # all that needs Python is written within; what returns is joins
        return _joined(docs, text, doc_id, k, percent)


def _joined(docs: DataFrame, text: str, doc_id: str, k: int, percent: int) -> DataFrame:
    spark = docs.sparkSession
    ship(spark)
    sc = spark.sparkContext
    body = docs.select(F.col(f"`{doc_id}`").cast("long").alias("id"), F.col(f"`{text}`").cast("binary").alias("body"))
    rows = durable(body.mapInArrow(_sketch_rows(k), SKETCHES), "sketches")
    ids = rows.where("not common").drop("common")
    shared = sc.broadcast(_common_tokens(rows.where("common")))

    # Classes of equal sets, then stars: in each min-hash bucket all classes against the smallest.
    key = ["n", "k1", "k2"]
    classes = ids.where("n > 0 and id is not null").groupBy(*key).agg(F.min("id").alias("rep"), F.count("*").alias("copies"), F.first("sketch").alias("sketch"))
    classes = durable(classes, "classes")
    keyed = classes.select("rep", "n", "sketch", F.posexplode("sketch").alias("r", "m"))
    centres = keyed.groupBy("r", "m").agg(F.min(F.struct("rep", "n", "sketch")).alias("centre"), F.count("*").alias("size")).where("size > 1")
    near = skew_join(keyed, centres, ["r", "m"], "size")
    alike = F.size(F.filter(F.zip_with("sketch", F.col("centre.sketch"), lambda a, b: a == b), lambda x: x)).alias("alike")
    near = near.where((F.col("rep") != F.col("centre.rep")) & _compatible(F.col("n"), F.col("centre.n"), F.col("centre.n"), percent))
    near = durable(near.select(F.col("rep").alias("q"), F.col("centre.rep").alias("t"), alike).where(F.col("alike") >= ALIKE).distinct(), "near")
    stars = near.where(F.col("alike") >= LINKED).select("q", "t")
    links = _verify(stars, stars.select("t").distinct().withColumn("x", F.col("t")), body, k, percent)
    groups = near.groupBy(F.col("q").alias("id")).agg(F.max_by("t", F.struct("alike", -F.col("t"))).alias("root"))

    # The matrix: prefix tokens of the classes, united by group.
    hot_level = int(np.log2(max(HOT_CLASSES, classes.count() / HOT_PART)))
    prefixes = body.mapInArrow(_prefix_rows(k, percent, shared, hot_level), "id bigint, n bigint, n_common int, prefix array<bigint>, deals array<bigint>")
    reps = classes.select(F.col("rep").alias("id")).distinct().join(groups, "id", "left")
    members = durable(reps.select("id", F.coalesce("root", "id").alias("g")), "members")
    weighed = members.join(members.groupBy("g").agg(F.count("*").alias("size")), "g")
    prefixes = durable(prefixes.join(shuffled(weighed), "id"), "prefixes")
    own = ["id", "g", "size", "n", "n_common"]
    tokens = prefixes.select(*own, F.size("prefix").alias("p"), F.posexplode(F.arrays_zip("prefix", "deals")).alias("pos", "t"))
    tokens = tokens.select(*own, "p", "pos", F.col("t.prefix").alias("token"), F.col("t.deals").cast("int").alias("deals"))
    united = [F.first("size").alias("other_size"), F.count("*").alias("holders"), F.min("n").alias("low"), F.max("n").alias("high"), F.min("pos").alias("other_pos")]
    # Of two groups the smaller one asks and the larger one answers with its union: one row a token, however many members.
    # A member asks its own group by tokens that another one has, too.
    n = F.col("n")
    asks = (F.struct("size", "g") < F.struct(F.col("other_size").alias("size"), F.col("other").alias("g"))) | ((F.col("g") == F.col("other")) & (F.col("holders") > 1))
    least_size, most_size = F.greatest(F.col("low"), F.ceil(percent * n / 100)), F.least(F.col("high"), F.floor(100 * n / F.lit(percent)))
    # The first token that two linked sets share stands early in both, for what stands before it isn't shared. A
    # common token counts only where it can be that first one; `needed` allows for those that are left out.
    early = (F.col("pos") <= n - _overlap(n, least_size, percent)) & (F.col("other_pos") <= most_size - _overlap(n, most_size, percent))
    counts = asks & _compatible(n, F.col("low"), F.col("high"), percent) & ((F.col("pos") < F.col("p") - F.col("n_common")) | early)
    usual = tokens.where("deals = 1").drop("deals").repartition("token")
    met = usual.join(usual.groupBy("token", F.col("g").alias("other")).agg(*united), "token").where(counts)
    # A hot token's askers are dealt by their id; its groups are met in every deal.
    hot = tokens.where("deals > 1").withColumn("deal", F.pmod(F.xxhash64("id"), F.col("deals")).cast("int"))
    answers = hot.groupBy("token", F.col("g").alias("other")).agg(*united, F.first("deals").alias("deals"))
    answers = answers.withColumn("deal", F.explode(F.sequence(F.lit(0), F.col("deals") - 1))).drop("deals")
    met = met.drop("token").unionByName(hot.drop("deals").join(shuffled(answers), ["token", "deal"]).where(counts).drop("token", "deal"))
    met = met.groupBy(F.col("id").alias("q"), "n", "n_common", F.col("other").alias("g")).agg(F.count("*").alias("met"), F.min("low").alias("low"), F.max("high").alias("high"))
    # A member x shares with q what both prefixes share, and then no more than is left of the one whose prefix
    # ends first in the order. Either may be that one; the members' sizes lie between low and high.
    rest = lambda size: F.floor(F.ceil(percent * size / F.lit(100)) - 1)
    needed = F.least(_overlap(n, least_size, percent) - rest(n), _overlap(n, most_size, percent) - rest(most_size) - 2) - F.col("n_common")
    opened = durable(met.where(F.col("met") >= needed).select("q", "g"), "opened")
    spent(prefixes, near)
    inside = opened.select("g").distinct().join(members, "g").select(F.col("g").alias("t"), F.col("id").alias("x"))
    more = _verify(opened.select("q", F.col("g").alias("t")), inside, body, k, percent)
    joined = components(links.unionByName(more), "q", "x")

    named = members.join(joined.withColumnRenamed("node", "id"), "id", "left").select(F.col("id").alias("rep"), F.coalesce("root", "id").alias("component"))
    found = durable(classes.drop("sketch").join(named, "rep"), "found")
    out = skew_join(ids.drop("sketch"), found.where("n > 0"), key, "copies", how="left")
    alone = F.coalesce(F.col("component"), F.col("id"))
    return out.select(F.col("id").alias(doc_id), F.col("n").alias("n_shingles"), F.when(F.col("id").isNotNull(), alone).alias("component_id"), F.coalesce("copies", F.lit(1)).alias("copies"))
