"""Benchmark decontamination with a generalised suffix automaton.

The normalised items of a benchmark go into one automaton over words. Documents are
streamed through it; after each word the automaton holds the longest run of words,
ending there, that some item contains. Runs of at least ``window`` words (or a whole
shorter item) are hits. The automaton is broadcast in blocks of about BLOCK_WORDS item
words, whatever the size of the benchmark; an item longer than a block is cut into
pieces that overlap by a window less one word, so no window is lost.

A benchmark of one block costs one pass over the documents and no shuffle. Of a larger
one, a Bloom filter of its windows (bounded bytes) first picks the distinct texts that can
hold any; only these meet the blocks, hits are kept as a narrow table by the hash of the
text, and that table is joined to the documents once.

Defined cases: a null or empty text has no words; an item without words is never
found; repeated items are reported each under its own id; repeated documents are
judged separately; an empty benchmark hits nothing; other columns pass through unless
an output has their name.
"""

from __future__ import annotations

import re
from collections import defaultdict

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..shipping import ship
from .common import durable, hash128, hidden, pieces, replaced, skew_join

#: Item words in one broadcast automaton (a word makes two states at most).
BLOCK_WORDS = 100_000
#: Largest Bloom filter of windows in bits (32 MiB): beyond it more texts pass in vain, none is missed.
BLOOM_BITS = 1 << 28
_MIX = (np.uint64(0x9E3779B97F4A7C15), np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB))
#: A-Z to a-z, other ASCII but letters and digits to a blank, all else as it is.
_NORMAL = bytes(b + 32 if 65 <= b <= 90 else b if 48 <= b <= 57 or 97 <= b <= 122 or b >= 128 else 32 for b in range(256))
_WORD = re.compile(rb"[^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+")


def normal_words(text: bytes | None) -> list[bytes]:
    return (text or b"").translate(_NORMAL).split()


class ItemAutomaton:
    """All word runs of a set of items, with the items that each run of ``window`` words comes from."""

    def __init__(self, items: list[list[bytes]], window: int):
        self.window = window
        self.vocabulary: dict[bytes, int] = {}
        coded = [[self.vocabulary.setdefault(w, len(self.vocabulary)) for w in item] for item in items]
        self.go: list[dict[int, int]] = [{}]
        self.up, self.length = [-1], [0]
        for item in coded:
            last = 0
            for w in item:
                last = self._extend(last, w)
        deep = sorted(range(1, len(self.go)), key=self.length.__getitem__)
        self.anchor = [-1] * len(self.go)  # the state of the last ``window`` words
        for s in deep:
            if self.length[s] >= window:
                self.anchor[s] = self.anchor[self.up[s]] if self.length[self.up[s]] >= window else s
        runs: dict[int, set[int]] = defaultdict(set)
        short: dict[int, list[tuple[int, int]]] = defaultdict(list)
        for k, item in enumerate(coded):
            s = 0
            for n, w in enumerate(item, 1):
                s = self.go[s][w]  # a run from an item's start never needs a shorter one
                if n >= window:
                    runs[self.anchor[s]].add(k)
            if 0 < len(item) < window:
                short[s].append((len(item), k))
        self.items_of = {s: tuple(sorted(x)) for s, x in runs.items()}
        self.short = dict(short)
        self.next_short = [-1] * len(self.go)  # this state or the nearest above it that ends a short item
        for s in deep:
            self.next_short[s] = s if s in self.short else self.next_short[self.up[s]]
        self.least = min([window, *(len(x) for x in coded if x)])

    def _extend(self, last: int, w: int) -> int:
        go, up, length = self.go, self.up, self.length
        if w in go[last]:
            known = go[last][w]
            return known if length[known] == length[last] + 1 else self._split(last, w, known)
        new = len(go)
        go.append({})
        length.append(length[last] + 1)
        up.append(0)
        p = last
        while p != -1 and w not in go[p]:
            go[p][w] = new
            p = up[p]
        if p != -1:
            q = go[p][w]
            up[new] = q if length[q] == length[p] + 1 else self._split(p, w, q)
        return new

    def _split(self, p: int, w: int, q: int) -> int:
        """A copy of ``q`` for its strings of up to length[p] + 1 words."""
        go, up = self.go, self.up
        copy = len(go)
        go.append(dict(go[q]))
        self.length.append(self.length[p] + 1)
        up.append(up[q])
        up[q] = copy
        while p != -1 and go[p].get(w) == q:
            go[p][w] = copy
            p = up[p]
        return copy

    def scan(self, words: list[bytes]) -> tuple[list[tuple[int, int]], set[int]]:
        """Hit word ranges [first, last], disjoint and ascending, and the items found."""
        code = self.vocabulary.get
        ids = np.fromiter((code(w, -1) for w in words), dtype=np.int64, count=len(words))
        edges = np.flatnonzero(np.diff(np.concatenate(([False], ids >= 0, [False])).astype(np.int8)))
        hits: list[tuple[int, int]] = []
        items: set[int] = set()
        go, up, length, anchor, next_short, window = self.go, self.up, self.length, self.anchor, self.next_short, self.window
        for begin, end in edges.reshape(-1, 2):  # a match has no word from outside the items
            if end - begin < self.least:
                continue
            s = n = 0
            for i, w in enumerate(ids[begin:end].tolist(), int(begin)):
                while s and w not in go[s]:
                    s = up[s]
                    n = length[s]
                if w in go[s]:
                    s = go[s][w]
                    n += 1
                reach = 0
                if n >= window:
                    reach = n
                    items.update(self.items_of[anchor[s]])
                t = next_short[s]
                while t > 0:
                    for size, k in self.short[t]:
                        if size <= n:
                            items.add(k)
                            reach = max(reach, size)
                    t = next_short[up[t]]
                if reach:
                    low = i - reach + 1
                    while hits and low <= hits[-1][1] + 1:
                        low = min(low, hits.pop()[0])
                    hits.append((low, i))
        return hits, items


HITS = "struct<n_words:bigint,spans:array<struct<first:bigint,last:bigint>>,items:array<bigint>,clean:string>"
_SPANS = pa.list_(pa.struct([("first", pa.int64()), ("last", pa.int64())]))
_HITS = pa.struct([("n_words", pa.int64()), ("spans", _SPANS), ("items", pa.list_(pa.int64())), ("clean", pa.string())])


def without(body: bytes, spans: list[tuple[int, int]]) -> str:
    """The text without these word ranges."""
    at = [m.span() for m in _WORD.finditer(body)]
    kept, begin = [], 0
    for first, last in spans:
        kept.append(body[begin : at[first][0]])
        begin = at[last][1]
    return b"".join([*kept, body[begin:]]).decode("utf-8", "replace")


def cut_items(words: list[bytes], most: int, window: int) -> list[list[bytes]]:
    """Pieces of at most ``most`` words (2 windows at least) that share a window less one word with the next."""
    most = max(most, 2 * window)
    if len(words) <= most:
        return [words] if words else []
    step = most - window + 1
    return [words[i : i + most] for i in range(0, len(words) - window + 1, step)]


def _pieces_udf(most: int, window: int):
    @F.arrow_udf("array<binary>")
    def cut(text: pa.Array) -> pa.Array:
        return pa.array([[b" ".join(x) for x in cut_items(normal_words(body), most, window)] for (body,) in pieces(text)], pa.list_(pa.binary()))

    return cut


def window_hashes(words: list[bytes], size: int) -> np.ndarray:
    """A 64-bit hash of each run of ``size`` words."""
    if len(words) < size:
        return np.empty(0, dtype=np.uint64)
    ids = np.fromiter(map(xxhash.xxh3_64_intdigest, words), dtype=np.uint64, count=len(words))
    key = ids[: len(words) - size + 1] + np.uint64(size)
    for j in range(1, size):
        key = (key ^ (key >> np.uint64(29))) * _MIX[0] + ids[j : len(words) - size + 1 + j]
    key = (key ^ (key >> np.uint64(30))) * _MIX[1]
    return (key ^ (key >> np.uint64(27))) * _MIX[2]


class WindowFilter:
    """Bloom filter of the windows of all items: two bits for each, 16 bits of room."""

    def __init__(self, words: int, most_bits: int):
        self.shift = np.uint64(64 - max(10, min(most_bits, 16 * max(1, words)).bit_length() - 1))
        self.bits = np.zeros(1 << (64 - int(self.shift) - 3), dtype=np.uint8)
        self.sizes: set[int] = set()

    def _places(self, keys: np.ndarray):
        for k in (keys, keys * _MIX[0]):
            at = k >> self.shift
            yield at >> np.uint64(3), np.uint8(1) << (at & np.uint64(7)).astype(np.uint8)

    def add(self, item: list[bytes], window: int) -> None:
        if item:
            size = min(window, len(item))
            self.sizes.add(size)
            for at, bit in self._places(window_hashes(item, size)):
                np.bitwise_or.at(self.bits, at, bit)

    def may_hold(self, words: list[bytes]) -> bool:
        for size in self.sizes:
            keys = window_hashes(words, size)
            (a, x), (b, y) = self._places(keys)
            if len(keys) and (((self.bits[a] & x) != 0) & ((self.bits[b] & y) != 0)).any():
                return True
        return False


def _filter_udf(shared):
    @F.arrow_udf("struct<n_words:bigint,open:boolean>")
    def measure(text: pa.Array) -> pa.Array:
        rows = [(len(words), shared.value.may_hold(words)) for words in (normal_words(body) for (body,) in pieces(text))]
        n, open_ = zip(*rows, strict=True) if rows else ((), ())
        return pa.StructArray.from_arrays([pa.array(n, pa.int64()), pa.array(open_, pa.bool_())], names=["n_words", "open"])

    return measure.asNondeterministic()


def _merged(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for low, high in sorted(spans):
        if out and low <= out[-1][1] + 1:
            low, high = out[-1][0], max(high, out.pop()[1])
        out.append((low, high))
    return out


def _scan_udf(shared, ids: list[int], cut: bool):
    """``cut``: also give the text without its hits, where it has any. Declared nondeterministic, so that a plan which
    filters and projects the result still scans once."""

    @F.arrow_udf(HITS)
    def scan(text: pa.Array) -> pa.Array:
        automaton, rows = shared.value, []
        for (body,) in pieces(text):
            words = normal_words(body)
            spans, items = automaton.scan(words)
            clean = without(body, spans) if cut and spans else None
            rows.append({"n_words": len(words), "spans": [{"first": a, "last": b} for a, b in spans], "items": sorted({ids[k] for k in items}), "clean": clean})
        return pa.array(rows, _HITS)

    return scan.asNondeterministic()


def _united_udf(cut: bool):
    """The hits of all blocks in one text as one."""

    @F.arrow_udf(HITS)
    def united(text: pa.Array, n_words: pa.Array, spans: pa.Array, items: pa.Array) -> pa.Array:
        rows = []
        for body, n, found, ids in pieces(text, n_words, spans, items):
            all_spans = _merged([(x["first"], x["last"]) for x in found or ()])
            clean = without(body, all_spans) if cut and all_spans else None
            rows.append({"n_words": n, "spans": [{"first": a, "last": b} for a, b in all_spans], "items": sorted(set(ids or ())), "clean": clean})
        return pa.array(rows, _HITS)

    return united.asNondeterministic()


def benchmark_hits(docs: DataFrame, benchmark: DataFrame, text: str = "text", item_id: str = "item_id", item_text: str = "text", window: int = 10, into: str = "hits", block_words: int = BLOCK_WORDS, cut: bool = False) -> DataFrame:
    """``docs`` with the struct ``into``: n_words, spans of hit words, ids of the items found; with ``cut`` also the
    text without them."""
    spark = docs.sparkSession
    ship(spark)
    sc, p = spark.sparkContext, hidden(docs, "cm_")
    body = F.col(f"`{text}`").cast("binary")
    items = benchmark.select(F.col(f"`{item_id}`").cast("long").alias("id"), F.col(f"`{item_text}`").cast("binary").alias("body")).where("id is not null and body is not null")
    size = items.agg(F.coalesce(F.sum(F.octet_length("body")), F.lit(0))).first()[0]
    blocks = max(1, -(-size // (5 * block_words)))  # a word and its blank take five bytes or so
    if blocks == 1:
        rows = sorted((r["id"], normal_words(r["body"])) for r in items.collect())
        shared = sc.broadcast(ItemAutomaton([w for _, w in rows], window))
        return docs.withColumn(into, _scan_udf(shared, [i for i, _ in rows], cut)(body))

    parts = items.select("id", F.posexplode(_pieces_udf(block_words, window)("body")).alias("part", "body"))
    parts = durable(parts.withColumn("block", F.pmod(F.xxhash64("id", "part"), F.lit(blocks)).cast("int")), "items")

    def block(k: int) -> list[tuple[int, list[bytes]]]:
        return sorted((r["id"], bytes(r["body"]).split()) for r in parts.where(F.col("block") == k).collect())

    windows = WindowFilter(size // 5, BLOOM_BITS)
    for k in range(blocks):
        for _, words in block(k):
            windows.add(words, window)
    h1, h2 = hash128(F.coalesce(F.col(f"`{text}`"), F.lit("")))
    rows = docs.withColumns({f"{p}1": h1, f"{p}2": h2, f"{p}m": _filter_udf(sc.broadcast(windows))(body)})
    rows = durable(rows, "measured")  # the one copy of the documents
    key = [f"{p}1", f"{p}2"]
    asked = durable(rows.where(f"{p}m.open").groupBy(*key).agg(F.count("*").alias(f"{p}n"), F.first(body).alias("body")), "asked")
    found = None
    for k in range(blocks):
        mine = block(k)
        scan = _scan_udf(sc.broadcast(ItemAutomaton([w for _, w in mine], window)), [i for i, _ in mine], False)
        hits = asked.select(*key, scan("body").alias("h")).where(F.size("h.spans") > 0).select(*key, "h.spans", "h.items")
        hits = durable(hits, "hits")
        found = hits if found is None else found.unionByName(hits)
    found = found.groupBy(*key).agg(F.flatten(F.collect_list("spans")).alias(f"{p}spans"), F.flatten(F.collect_list("items")).alias(f"{p}items"))
    found = asked.select(*key, f"{p}n").join(found, key)
    out = skew_join(rows, found, key, f"{p}n", how="left")
    out = out.withColumn(into, _united_udf(cut)(body, f"{p}m.n_words", f"{p}spans", f"{p}items"))
    keep = [c for c in docs.columns if c.lower() != into.lower()]
    return out.select(*[F.col(f"`{c}`") for c in keep], into)


def measure_hits(hits: DataFrame, into: str = "hits") -> DataFrame:
    """Replaces the struct by n_words, n_hit, n_items, items_sha256 and contaminated."""
    h = F.col(into)
    n_hit = F.aggregate(h["spans"], F.lit(0).cast("long"), lambda n, x: n + x["last"] - x["first"] + 1)
    ids = F.array_sort(F.transform(h["items"], lambda x: x.cast("string")))
    return replaced(
        hits.withColumn(into, h),
        n_words=h["n_words"],
        n_hit=n_hit,
        n_items=F.size(h["items"]).cast("long"),
        items_sha256=F.sha2(F.array_join(ids, ","), 256),
        contaminated=n_hit > 0,
    ).drop(into)


def contamination(docs: DataFrame, benchmark: DataFrame, text: str = "text", window: int = 10, block_words: int = BLOCK_WORDS) -> DataFrame:
    """``docs`` with n_words, n_hit, n_items, items_sha256 and contaminated; all other columns pass through."""
    into = hidden(docs, "cm_hits")
    return measure_hits(benchmark_hits(docs, benchmark, text, window=window, into=into, block_words=block_words), into)


def decontaminate(docs: DataFrame, benchmark: DataFrame, text: str = "text", window: int = 10, most_covered: float = 0.5) -> DataFrame:
    """Documents without their hit spans; a document is dropped when hits cover more than ``most_covered`` of its words."""
    into = hidden(docs, "cm_hits")
    rows = benchmark_hits(docs, benchmark, text, window=window, into=into, cut=True)
    n_hit = F.aggregate(F.col(into)["spans"], F.lit(0).cast("long"), lambda n, x: n + x["last"] - x["first"] + 1)
    rows = rows.where(n_hit <= most_covered * F.col(into)["n_words"])
    return rows.withColumn(text, F.coalesce(F.col(into)["clean"], F.col(f"`{text}`"))).select(*[F.col(f"`{c}`") for c in docs.columns])
