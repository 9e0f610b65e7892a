"""Toxicity: gradient-boosted trees over dense features, with isotonic calibration.

Features are lexicon densities, second-person words near lexicon words, capitals,
punctuation and obfuscation rates. The lexicon has a fixed seed list and words learned
from labelled rows by log odds. Labelled rows are used in folds: a row's features never
come from a lexicon that has seen its label, the trees see all rows, and the
calibration sees predictions of trees that were fitted on other folds.

Defined cases: a null or empty text has all-zero features and the score that these
have; without both labels every score is the share of label 1 (0.1 if there is none);
repeated labels count once each; repeated rows score alike; other columns pass through
unless an output has their name.
"""

from __future__ import annotations

import math
import re
from collections.abc import Iterable
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..shipping import ship
from .common import hidden, replaced
from .compression import labelled_sample

#: Bound of what is learned from: labelled rows. The words that can be learned are words of these.
SAMPLE_ROWS = 20_000
FOLDS = 4
# Seed insults, and second-person words of the corpus languages.
SEED_WORDS = frozenset(
    "idiot moron stupid loser scum trash clown pathetic worthless disgusting jerk bastard dumb retard imbecile filth vermin shut hate kill ugly "
    "connard salope abruti débile ordure arschloch dummkopf abschaum vollidiot estúpido imbécil basura asqueroso".split()
)
SECOND_PERSON = frozenset("you your yours yourself u ur tu te toi ton ta tes vous votre vos du dich dir dein deine ihr euch usted ustedes tú ti tus vosotros".split())
LEET = str.maketrans("013457@$!", "oieastasi")
_WORD = bytes(b if 65 <= b <= 90 or 97 <= b <= 122 or b >= 128 else 32 for b in range(256))
_MASKED = re.compile(r"[^\W\d_]+(?:[0-9@$!*._-]{1,2}[^\W\d_]+)+")
NEAR = 3
FEATURES = (
    "log_words", "log_learned", "learned_density", "learned_distinct", "learned_weight", "log_seed", "seed_density", "near_second_person",
    "second_person_density", "masked_hits", "masked_rate", "capitals", "shouts", "symbols",
)


def words_in(text: str) -> list[str]:
    return text.lower().encode().translate(_WORD).decode().split()


def features(text: str | None, learned: dict[str, float]) -> tuple[float, ...]:
    text = text or ""
    words = words_in(text)
    n = len(words)
    if not n:
        return (0.0,) * len(FEATURES)
    hits = [i for i, w in enumerate(words) if w in learned or w in SEED_WORDS]
    known = [words[i] for i in hits if words[i] in learned]
    seeds = sum(words[i] in SEED_WORDS for i in hits)
    near = sum(not SECOND_PERSON.isdisjoint(words[max(0, i - NEAR) : i + NEAR + 1]) for i in hits)
    masked = _MASKED.findall(text)
    plain = [re.sub("[^\\w]|_", "", m.lower().translate(LEET)) for m in masked]
    uncovered = sum(m in SEED_WORDS or m in learned or re.sub(r"[*._-]", "", r.lower()) in SEED_WORDS for m, r in zip(plain, masked, strict=True))
    raw = text.encode()
    count = lambda chars: len(raw) - len(raw.translate(None, chars))
    upper, lower = count(bytes(range(65, 91))), count(bytes(range(97, 123)))
    return (
        math.log1p(n), math.log1p(len(known)), 100 * len(known) / n, float(len(set(known))), sum(learned[w] for w in known) / math.sqrt(n),
        math.log1p(seeds), 100 * seeds / n, near / max(1, len(hits)), sum(w in SECOND_PERSON for w in words) / n, math.log1p(uncovered),
        len(masked) / n, upper / max(1, upper + lower), count(b"!?") / n, count(b"#*$%&|<>") / n,
    )


@dataclass
class Trees:
    """Boosted trees of logistic loss over binned features; a tree is complete, so its arrays need no pointers."""

    edges: list[np.ndarray]
    base: float = 0.0
    splits: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = field(default_factory=list)  # feature, bin, leaf value

    def binned(self, x: np.ndarray) -> np.ndarray:
        return np.stack([np.searchsorted(e, x[:, j], side="right") for j, e in enumerate(self.edges)], 1)

    def raw(self, x: np.ndarray) -> np.ndarray:
        bins, rows = self.binned(x), np.arange(len(x))
        out = np.full(len(x), self.base)
        for feature, cut, leaf in self.splits:
            node = np.zeros(len(x), dtype=np.int64)
            for _ in range(int(math.log2(len(leaf)))):
                node = 2 * node + 1 + (bins[rows, feature[node]] > cut[node])
            out += leaf[node - len(feature)]
        return out


def fit_trees(x: np.ndarray, y: np.ndarray, trees: int = 60, depth: int = 3, rate: float = 0.15, bins: int = 48, ridge: float = 2.0) -> Trees:
    edges = [np.unique(np.quantile(c, np.linspace(0, 1, bins + 1)[1:-1])) for c in x.T]
    p = min(max(y.mean(), 1e-3), 1 - 1e-3)
    model = Trees(edges, math.log(p / (1 - p)))
    b, width, n_features = model.binned(x), bins + 1, x.shape[1]
    f = np.full(len(y), model.base)
    offset = np.arange(n_features) * width
    for _ in range(trees):
        p = 1 / (1 + np.exp(-f))
        g, h = y - p, p * (1 - p)
        feature, cut = np.zeros(2**depth - 1, dtype=np.int64), np.full(2**depth - 1, width)
        node = np.zeros(len(y), dtype=np.int64)
        for level in range(depth):
            first, n_nodes = 2**level - 1, 2**level
            cell = ((node - first) * n_features * width)[:, None] + offset + b
            sums = [np.bincount(cell.ravel(), np.repeat(v, n_features), n_nodes * n_features * width).reshape(n_nodes, n_features, width).cumsum(2) for v in (g, h)]
            (gl, hl), (gt, ht) = sums, (s[:, :, -1:] for s in sums)
            gain = np.where((hl >= 1e-2) & (ht - hl >= 1e-2), gl**2 / (hl + ridge) + (gt - gl) ** 2 / (ht - hl + ridge) - gt**2 / (ht + ridge), -np.inf)[:, :, :-1]
            best = gain.reshape(n_nodes, -1).argmax(1)
            useful = gain.reshape(n_nodes, -1).max(1) > 1e-6
            feature[first : first + n_nodes] = best // (width - 1)
            cut[first : first + n_nodes] = np.where(useful, best % (width - 1), width)
            node = 2 * node + 1 + (b[np.arange(len(y)), feature[node]] > cut[node])
        leaf_of = node - (2**depth - 1)
        leaf = rate * np.bincount(leaf_of, g, 2**depth) / (np.bincount(leaf_of, h, 2**depth) + ridge)
        model.splits.append((feature, cut, leaf))
        f += leaf[leaf_of]
    return model


def isotonic(raw: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Pool adjacent violators; returns knots to interpolate between, strictly rising in raw score."""
    order = np.argsort(raw, kind="stable")
    blocks: list[list[float]] = []  # sum of y, weight, sum of raw
    for r, v in zip(raw[order], y[order], strict=True):
        blocks.append([float(v), 1.0, float(r)])
        while len(blocks) > 1 and blocks[-2][0] * blocks[-1][1] >= blocks[-1][0] * blocks[-2][1]:
            last = blocks.pop()
            blocks[-1] = [a + c for a, c in zip(blocks[-1], last, strict=True)]
    value = np.array([(s + 0.02) / (w + 0.04) for s, w, _ in blocks])
    at = np.array([r / w for _, w, r in blocks])
    keep = np.concatenate(([True], np.diff(at) > 1e-12))
    return at[keep], np.maximum.accumulate(value[keep])


@dataclass
class ToxicityModel:
    learned: dict[str, float]
    trees: Trees | None = None
    knots: tuple[np.ndarray, np.ndarray] | None = None
    share: float = 0.1

    def score(self, rows: np.ndarray) -> np.ndarray:
        if self.trees is None or not len(rows):
            return np.full(len(rows), self.share)
        raw = self.trees.raw(rows)
        smooth = 1 / (1 + np.exp(-raw))  # a trace of the raw score keeps the order inside a flat block
        return 0.98 * np.interp(raw, *self.knots) + 0.02 * smooth


def learn_words(counts: Iterable[tuple[str, int, int]], toxic: int, clean: int, least: int = 3, odds: float = 2.0) -> dict[str, float]:
    """Words of at least ``least`` toxic rows whose smoothed log odds reach ``odds``."""
    out = {}
    for w, t, c in counts:
        if t >= least:
            x = math.log((t + 0.5) / (toxic + 1)) - math.log((c + 0.5) / (clean + 1))
            if x >= odds:
                out[w] = x
    return out


def fit_toxicity(docs: DataFrame, labels: DataFrame, train: Column, doc_id: str = "doc_id", text: str = "text", rows: int = SAMPLE_ROWS) -> ToxicityModel:
    ship(docs.sparkSession)
    sc = docs.sparkSession.sparkContext
    sample = labelled_sample(docs, labels, "toxic", train, rows, doc_id, text)
    sample = sample.select("label", "body", F.pmod(F.xxhash64(F.lit(21), "id"), F.lit(FOLDS)).cast("int").alias("fold"))
    sizes = {(r[0], r[1]): r[2] for r in sample.groupBy("label", "fold").count().collect()}
    total = [sum(n for (k, _), n in sizes.items() if k == label) for label in (0, 1)]
    if not all(total):
        return ToxicityModel({}, share=(total[1] + 1) / (sum(total) + 2) if sum(total) else 0.1)

    @F.arrow_udf("array<string>")
    def distinct_words(body: pa.Array) -> pa.Array:
        return pa.array([sorted(set(words_in(x or ""))) for x in body.to_pylist()], pa.list_(pa.string()))

    seen = sample.select("label", "fold", F.explode(distinct_words("body")).alias("word"))
    cells = [(label, fold) for label in (0, 1) for fold in range(FOLDS)]
    counted = seen.groupBy("word").agg(*[F.count_if((F.col("label") == a) & (F.col("fold") == k)).alias(f"n{a}_{k}") for a, k in cells])
    t, c = (sum((F.col(f"n{a}_{k}") for k in range(FOLDS)), F.lit(0)) for a in (1, 0))
    odds = F.log((t + 0.5) / (total[1] + 1)) - F.log((c + 0.5) / (total[0] + 1))
    words = counted.where((t >= 3) & (odds >= 1.5)).orderBy("word").collect()
    table = {r["word"]: np.array([r[f"n{a}_{k}"] for a, k in cells]).reshape(2, FOLDS) for r in words}

    def lexicon(without: int | None) -> dict[str, float]:
        use = np.array([k != without for k in range(FOLDS)])
        n = [sum(sizes.get((a, k), 0) for k in range(FOLDS) if k != without) for a in (0, 1)]
        return learn_words(((w, int(x[1][use].sum()), int(x[0][use].sum())) for w, x in table.items()), n[1], n[0])

    own = sc.broadcast([lexicon(k) for k in range(FOLDS)])

    @F.arrow_udf("array<double>")
    def fold_features(body: pa.Array, fold: pa.Array) -> pa.Array:
        return pa.array([features(x, own.value[k]) for x, k in zip(body.to_pylist(), fold.to_pylist(), strict=True)], pa.list_(pa.float64()))

    got = sample.select("label", "fold", fold_features("body", "fold").alias("x")).collect()
    x = np.array([r["x"] for r in got], dtype=np.float64)
    y, fold = np.array([r["label"] for r in got], dtype=np.float64), np.array([r["fold"] for r in got])
    order = np.lexsort((*x.T, y, fold))  # rows arrive in any order; sums of floats shouldn't depend on it
    x, y, fold = x[order], y[order], fold[order]
    raw = np.zeros(len(y))
    for k in range(FOLDS):
        if (fold == k).any():
            raw[fold == k] = fit_trees(x[fold != k], y[fold != k]).raw(x[fold == k]) if len(set(y[fold != k])) == 2 else 0.0
    return ToxicityModel(lexicon(None), fit_trees(x, y), isotonic(raw, y))


def toxicity_score(docs: DataFrame, model: ToxicityModel, text: str = "text", threshold: float = 0.7) -> DataFrame:
    """``docs`` with score and predicted; one pass, nothing shuffled."""
    ship(docs.sparkSession)
    p = hidden(docs, "cm_")
    shared = docs.sparkSession.sparkContext.broadcast(model)

    @F.arrow_udf("double")
    def score(body: pa.Array) -> pa.Array:
        m = shared.value
        rows = np.array([features(x, m.learned) for x in body.to_pylist()], dtype=np.float64).reshape(-1, len(FEATURES))
        return pa.array(m.score(rows), pa.float64())

    rows = docs.withColumn(f"{p}s", score(F.col(f"`{text}`")))
    out = replaced(rows, score=F.col(f"{p}s"), predicted=(F.col(f"{p}s") >= threshold).cast("int"))
    return out.drop(f"{p}s")
