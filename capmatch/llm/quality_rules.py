"""Quality rules under weak supervision.

Rules vote good, vote bad or abstain. Expectation-maximisation over the counts of
vote patterns (3^rules at most, whatever the corpus) estimates how far each rule can
be trusted in either class, and a document is kept by its posterior probability of
being good instead of having to pass every rule.

Defined cases: a null or empty text has no words and fails the base; an empty table
gives an empty result (and the prior as model); repeated rows count and are judged
separately; other columns pass through unless an output has their name.
"""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..shipping import ship
from .common import hidden, pieces, replaced

#: Fixed values of the base contract.
SYMBOLS = b"#*$%&|<>"
WINDOW = 5
LEAST_WORDS, MOST_REPEATED = 10, 20

FEATURES = (
    "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines", "n_distinct",
    "n_upper", "n_lower", "n_digits", "n_shouts", "n_closed",
)
_UPPER, _LOWER, _DIGITS, _SHOUTS = bytes(range(65, 91)), bytes(range(97, 123)), bytes(range(48, 58)), b"!?"
_MIX = np.uint64(0x9E3779B97F4A7C15)


def repeated_words(words: list[bytes]) -> int:
    """Words inside a window of WINDOW words that occurs twice or more in the text, its first occurrence included."""
    n = len(words)
    if n <= WINDOW:
        return 0
    ids = np.fromiter(map(hash, words), dtype=np.int64, count=n).view(np.uint64)
    key = ids[: n - WINDOW + 1].copy()
    for k in range(1, WINDOW):
        key = (key ^ (key >> np.uint64(29))) * _MIX + ids[k : n - WINDOW + 1 + k]
    _, at, count = np.unique(key, return_inverse=True, return_counts=True)
    if len(count) == len(key):
        return 0
    start = np.flatnonzero(count[at] > 1)
    edge = np.zeros(n + 1, dtype=np.int64)
    edge[start] += 1
    edge[start + WINDOW] -= 1
    return int((np.cumsum(edge) > 0).sum())


def measures(text: bytes | None) -> tuple[int, ...]:
    """The values of FEATURES for one whole text."""
    text = text or b""
    words = text.split()
    if not words:
        return (0,) * len(FEATURES)
    body = b"".join(words)
    without = lambda chars: len(body) - len(body.translate(None, chars))
    lines = [x for x in text.split(b"\n") if x.strip()]
    return (
        len(words), len(body.decode("utf-8", "replace")), without(SYMBOLS), len(lines) - len(set(lines)), repeated_words(words),
        len(lines), len(set(words)), without(_UPPER), without(_LOWER), without(_DIGITS), without(_SHOUTS),
        sum(x.rstrip()[-1:] in b".!?:;" for x in lines),
    )


def _measure_udf():
    fields = [(f, pa.int64()) for f in FEATURES]

    @F.arrow_udf("struct<" + ",".join(f"{f}:bigint" for f in FEATURES) + ">")
    def measure(text: pa.Array) -> pa.Array:
        rows = [measures(x) for (x,) in pieces(text)]
        columns = zip(*rows, strict=True) if rows else [[] for _ in FEATURES]
        return pa.StructArray.from_arrays([pa.array(c, pa.int64()) for c in columns], names=[f for f, _ in fields])

    return measure.asNondeterministic()  # else a plan that filters by it and returns it measures twice


@dataclass(frozen=True)
class Rule:
    """``good`` and ``bad`` are conditions over the measures; where neither holds the rule abstains."""

    name: str
    bad: Callable[[Callable[[str], Column]], Column]
    good: Callable[[Callable[[str], Column]], Column]


def _share(m, part: str, whole: str) -> Column:
    return m(part) / F.greatest(m(whole), F.lit(1))


def _never(m) -> Column:
    return F.lit(False)


#: Defects vote bad or abstain, for most bad documents have one kind of defect only and lacking the others is
#: no merit; the last three vote good on signs of ordinary prose.
RULES = (
    Rule("symbols", lambda m: _share(m, "n_symbols", "n_words") > 0.1, _never),
    Rule("line_repeats", lambda m: (m("n_dup_lines") >= 3) & (_share(m, "n_dup_lines", "n_lines") > 0.3), _never),
    Rule("word_repeats", lambda m: _share(m, "n_repeat_words", "n_words") > 0.2, _never),
    Rule("word_length", lambda m: ~_share(m, "word_chars", "n_words").between(2.2, 14), _never),
    Rule("capitals", lambda m: m("n_upper") > 0.4 * (m("n_upper") + m("n_lower")), _never),
    Rule("shouting", lambda m: _share(m, "n_shouts", "n_words") > 0.2, _never),
    Rule("digits", lambda m: (m("n_words") >= 20) & (_share(m, "n_digits", "word_chars") > 0.4), _never),
    Rule("variety", lambda m: (m("n_words") >= 10) & (_share(m, "n_distinct", "n_words") < F.when(m("n_words") <= 100, 0.55).when(m("n_words") <= 1000, 0.2).otherwise(0.05)), lambda m: (m("n_words") >= 20) & (_share(m, "n_distinct", "n_words") > 0.3)),
    Rule("length", lambda m: m("n_words") < 5, lambda m: m("n_words") >= 40),
    Rule("sentences", _never, lambda m: _share(m, "n_closed", "n_lines") > 0.6),
)


def _logit(x):
    return np.log(x) - np.log1p(-x)


@dataclass(frozen=True)
class VoteModel:
    """``good`` is the share of good documents; ``bad_right[j]`` and ``good_right[j]`` say how probably rule j
    is right when it votes bad, and when it votes good."""

    good: float
    bad_right: tuple[float, ...]
    good_right: tuple[float, ...]

    def posterior(self, votes: np.ndarray) -> np.ndarray:
        """P(good) for rows of votes in {1 good, 0 bad, -1 abstain}: by Bayes' rule a vote weighs its odds of
        being right over the odds that its class has anyway."""
        prior = _logit(self.good)
        up, down = _logit(np.asarray(self.good_right)) - prior, _logit(np.asarray(self.bad_right)) + prior
        log = np.where(votes == 1, up, np.where(votes == 0, -down, 0.0)).sum(1)
        return 1 / (1 + np.exp(-np.clip(prior + log, -500, 500)))


#: What is assumed before any vote is seen: the share of good documents and how often a vote is right.
GOOD, TRUST = 0.75, 0.85
#: Constraints that keep EM from a solution that means something else than good and bad. A corpus is mostly but not
#: wholly good (silent documents carry the prior, so EM alone lets it run to 1); a defect speaks two to one against a
#: document at least and a merit never against it (a defect that most otherwise ordinary texts have would else be learned
#: as harmless: on the given tables, unconstrained EM forgives the symbol rule and keeps half of the labelled bad rows).
LEAST_GOOD, MOST_GOOD, LEAST_ODDS, LEAST_RIGHT, MOST_RIGHT = 0.6, 0.95, 2.0, 0.6, 0.999


def fit_votes(patterns: np.ndarray, counts: np.ndarray, rounds: int = 300, weight: float = 50.0) -> VoteModel:
    """EM over weighted vote patterns: documents get posteriors, rules the mean posterior of where they voted.

    ``weight`` pseudo-votes hold each rule to its start; within the constraints above
    a rule can lose its say but not turn round.
    """
    m = patterns.shape[1] if patterns.size else len(RULES)
    model = VoteModel(GOOD, (TRUST,) * m, (TRUST,) * m)
    if not counts.sum():
        return model
    for _ in range(rounds):
        p = model.posterior(patterns)
        good = float(np.clip((counts @ p + GOOD * weight) / (counts.sum() + weight), LEAST_GOOD, MOST_GOOD))
        votes = [counts[:, None] * (patterns == side) for side in (0, 1)]
        bad_right = (((1 - p)[:, None] * votes[0]).sum(0) + TRUST * weight) / (votes[0].sum(0) + weight)
        good_right = ((p[:, None] * votes[1]).sum(0) + TRUST * weight) / (votes[1].sum(0) + weight)
        least = LEAST_ODDS * (1 - good) / (LEAST_ODDS * (1 - good) + good)
        new = VoteModel(good, tuple(np.clip(bad_right, max(LEAST_RIGHT, least), MOST_RIGHT).tolist()), tuple(np.clip(good_right, good, MOST_RIGHT).tolist()))
        done = np.allclose((new.good, *new.bad_right, *new.good_right), (model.good, *model.bad_right, *model.good_right), rtol=0, atol=1e-10)
        model = new
        if done:
            break
    return model


def with_votes(docs: DataFrame, text: str, into: str, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """Adds the struct ``<into>m`` of measures and ``<into>votes``, one of + - . for each rule."""
    ship(docs.sparkSession)
    rows = docs.withColumn(f"{into}m", _measure_udf()(F.col(f"`{text}`").cast("binary")))
    m = lambda name: F.col(f"{into}m")[name]
    return rows.withColumn(f"{into}votes", F.concat(*[F.when(r.bad(m), "-").when(r.good(m), "+").otherwise(".") for r in rules]))


def fit(voted: DataFrame, votes: str) -> tuple[VoteModel, dict[str, float]]:
    """The model, and the posterior of each vote pattern that occurs: at most 3^rules rows reach the driver."""
    found = {r[0]: r[1] for r in voted.groupBy(votes).count().collect()}
    if not found:
        return fit_votes(np.empty((0, 0)), np.empty(0)), {}
    signs = {"+": 1, "-": 0, ".": -1}
    patterns = np.array([[signs[c] for c in k] for k in sorted(found)], dtype=np.int8).reshape(len(found), -1)
    counts = np.array([found[k] for k in sorted(found)], dtype=np.float64)
    model = fit_votes(patterns, counts)
    return model, dict(zip(sorted(found), model.posterior(patterns).tolist(), strict=True))


def _judged(voted: DataFrame, p: str, posterior: dict[str, float], threshold: float) -> DataFrame:
    """Adds <p>quality, <p>failed and <p>kept; the table of patterns has 3^rules rows at most."""
    known = voted.sparkSession.createDataFrame(sorted(posterior.items()), f"{p}pattern string, {p}quality double")
    rows = voted.join(F.broadcast(known), F.col(f"{p}votes") == F.col(f"{p}pattern"), "left")
    m = lambda name: F.col(f"{p}m")[name]
    failed = (m("n_words") < LEAST_WORDS) | (100 * m("n_repeat_words") > MOST_REPEATED * m("n_words"))
    rows = rows.withColumn(f"{p}failed", failed)
    return rows.withColumn(f"{p}kept", ~F.col(f"{p}failed") & (F.coalesce(F.col(f"{p}quality"), F.lit(0.0)) >= threshold))


def _posterior(docs: DataFrame, text: str, p: str) -> dict[str, float]:
    return fit(with_votes(docs.select(F.col(f"`{text}`").alias("text")), "text", p), f"{p}votes")[1]


def quality_rules(docs: DataFrame, text: str = "text", threshold: float = 0.5) -> DataFrame:
    """``docs`` with the base measures, ``base_failed``, ``votes``, ``quality`` (posterior) and ``kept``: one
    pass to fit, one to judge. Nothing is shuffled but the counts of vote patterns."""
    p = hidden(docs, "cm_")
    rows = _judged(with_votes(docs, text, p), p, _posterior(docs, text, p), threshold)
    added = {f: F.col(f"{p}m")[f] for f in FEATURES[:5]} | {"base_failed": F.col(f"{p}failed")}
    out = replaced(rows, **added, votes=F.col(f"{p}votes"), quality=F.col(f"{p}quality"), kept=F.col(f"{p}kept"))
    return out.drop(*[c for c in out.columns if c.startswith(p)])


def rule_report(docs: DataFrame, text: str = "text") -> DataFrame:
    """The fit: (rule, n_bad, n_good, bad_right, good_right, good), how often each rule voted and how far it is trusted."""
    p = hidden(docs, "cm_")
    voted = with_votes(docs.select(F.col(f"`{text}`").alias("text")), "text", p)
    model = fit(voted, f"{p}votes")[0]
    at = lambda k: F.substring(F.col(f"{p}votes"), k + 1, 1)
    counts = voted.agg(*[F.count_if(at(k) == sign).alias(f"{name}_{k}") for k in range(len(RULES)) for sign, name in (("-", "bad"), ("+", "good"))]).first()
    rows = [(r.name, counts[f"bad_{k}"], counts[f"good_{k}"], model.bad_right[k], model.good_right[k], model.good) for k, r in enumerate(RULES)]
    return docs.sparkSession.createDataFrame(rows, "rule string, n_bad long, n_good long, bad_right double, good_right double, good double")


def quality_filter(docs: DataFrame, text: str = "text", threshold: float = 0.5) -> DataFrame:
    """The rows of ``docs`` that are kept, with the columns they came with."""
    p = hidden(docs, "cm_")
    rows = _judged(with_votes(docs, text, p), p, _posterior(docs, text, p), threshold)
    return rows.where(f"{p}kept").select(*[F.col(f"`{c}`") for c in docs.columns])
