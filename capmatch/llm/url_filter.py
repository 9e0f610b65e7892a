"""URL filters: ordered host and path rules, then naive Bayes over segmented names.

Names in hosts are often words run together. A unigram model of the pages' own words
splits them with Viterbi's algorithm, and multinomial naive Bayes scores host and path
tokens. It learns from weak labels: a url is taken as unwanted when its page's visible
text is dense with seed words, or when one of its own tokens is a seed word; all others as
wanted. The verdict is the classifier's alone: seed words carry only the weight that the
counts give them, and words that keep company with unwanted pages get theirs likewise, so
hosts without any seed word are judged by their other words. Rules are decisions about
sites; they overrule the model and don't train it.

Every word and every token enters its model, however rare: the models are tables, not
dictionaries. Distinct names ask the word counts for their substrings, and tokens get
their weights, by joins; only keys that hold many rows are broadcast (``skew_join``).

Defined cases: a null url, or one without ``://``, has an empty host and path, fits no
rule and has no token; it gets the prior's verdict, allow. Null html adds no word. A run
of more than RUN letters is taken RUN letters at a time. Repeated rows are judged alike,
null page ids too; an empty table gives an empty result; a column named like an output
gives way to it.
"""

from __future__ import annotations

import math
import re
from collections.abc import Mapping

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..shipping import ship
from .common import ascii_lower, durable, hidden, replaced, skew_join

# The rules of the query contract as (verdict, host, path).
RULES = (("allow", "com", "/"), ("block", "example.com", "/en/"), ("allow", "www.example.com", "/en/"), ("block", "net", "/es/"), ("block", "net", "/fr/"))
# Seed words of advertising, adult, gambling, pharmacy and loan sites.
SEEDS = (
    "spam", "casino", "poker", "jackpot", "bet", "bets", "betting", "pills", "viagra", "cialis", "pharma", "porn", "xxx", "adult", "sex",
    "escort", "payday", "loans", "ads", "adserver", "clickbait", "malware", "warez", "torrent",
)
#: Words that sites of either kind join with others: known to the splitter, without weight of their own.
JOINERS = ("free", "win", "cheap", "farm", "track", "best", "online", "shop", "buy", "blog", "news", "www", "mail", "site", "web", "example", "com", "net", "org")
#: Longest word inside a run, and longest run that is split as one; a run that is a word itself may be of any length.
LONGEST, RUN = 40, 256
#: A page speaks of unwanted things when this share of its visible words, and this many of them, are seed words.
DENSE_SHARE, DENSE_WORDS = 0.02, 3
#: Visible text: all but tags, scripts and styles.
HIDDEN = "(?s)<(script|style)\\b.*?</\\1>|<[^>]*>"
#: Substrings of this many names are joined as a key of their own even if no word, as they may be hot.
CROWD = 1000


def host_of(url: Column) -> Column:
    return ascii_lower(F.regexp_extract(_rest(url), "^[^/?#]*", 0))


def path_of(url: Column) -> Column:
    return F.regexp_extract(_rest(url), "^[^/?#]*([^?#]*)", 1)


def _rest(url: Column) -> Column:
    at = F.instr(url, "://")
    return F.when(at > 0, F.substr(url, at + 3)).otherwise(F.lit(""))


def best_rule(host: Column, path: Column, rules=RULES) -> tuple[Column, Column]:
    """(rule, verdict) of the longest rule that fits the host or a parent of it and begins the path; else nulls."""
    rule, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for action, h, p in sorted(rules, key=lambda r: len(r[1] + r[2])):  # the longest is tested first
        fits = ((host == h) | host.endswith("." + h)) & path.startswith(p)
        rule, verdict = F.when(fits, h + p).otherwise(rule), F.when(fits, action).otherwise(verdict)
    return rule, verdict


def best_split(name: str, cost: Mapping[str, float], unknown: float) -> list[str]:
    """Most probable words of a run of letters under a unigram model; unknown words cost by their length."""
    best, cut = [0.0], [0]
    for end in range(1, len(name) + 1):
        options = []
        for begin in {*range(max(0, end - LONGEST), end), *([0] if end == len(name) else [])}:
            word = name[begin:end]
            price = cost.get(word, unknown + len(word) * math.log(10))
            options.append((best[begin] + price, begin))
        price, begin = min(options)
        best.append(price)
        cut.append(begin)
    words, end = [], len(name)
    while end:
        words.append(name[cut[end] : end])
        end = cut[end]
    return words[::-1]


def names_in(host: str, path: str) -> list[str]:
    """Runs of letters of host and path; numbers all count as one token, a path name is marked by a slash."""
    runs = lambda x: [w[i : i + RUN] for w in re.findall("[^\\W\\d_]+", x) for i in range(0, len(w), RUN)]
    out = runs(host) + ["/" + w for w in runs(path.lower())]
    return out + ["0"] * len(re.findall("[0-9]+", path))


def visible_words(html: Column) -> Column:
    shown = F.regexp_replace(F.coalesce(html, F.lit("")), HIDDEN, " ")
    return F.regexp_extract_all(F.lower(shown), F.lit("\\p{L}{2,}"), F.lit(0))


def word_counts(pages: DataFrame, html: str) -> DataFrame:
    """(word, n): all words of the visible text."""
    words = pages.select(F.explode(visible_words(F.col(f"`{html}`"))).alias("word"))
    return durable(words.groupBy("word").agg(F.count("*").alias("n")), "words")


def dense(html: Column, seeds: tuple[str, ...]) -> Column:
    """The page's visible text is dense with seed words. Pages without any (most) are told by one search."""
    words = visible_words(html)
    n = F.size(F.filter(words, lambda w: w.isin(*seeds)))
    some = F.coalesce(F.lower(html).rlike("\\b(" + "|".join(seeds) + ")\\b"), F.lit(False))
    return F.when(some, (n >= DENSE_WORDS) & (n >= DENSE_SHARE * F.size(words))).otherwise(False) if seeds else F.lit(False)


def split_runs(runs: DataFrame, words: DataFrame, seeds: tuple[str, ...] = SEEDS) -> DataFrame:
    """Distinct ``run`` with the words it is made of (``split``). Seeds and joiners count as a tenth of the commonest word at least."""
    given = sorted({*seeds, *JOINERS})
    usual = words.agg(F.max("n")).first()[0] or 1
    seen = {r["word"]: r["n"] for r in words.where(F.col("word").isin(given)).collect()}
    prices = {w: max(seen.get(w, 0), usual // 10 + 1) for w in given}
    others = words.where(~F.col("word").isin(given))
    total = (others.agg(F.sum("n")).first()[0] or 0) + sum(prices.values())
    prices = {w: -math.log(n / total) for w, n in prices.items()}

    run = F.col("run")
    some = F.transform(
        F.sequence(F.lit(1), F.char_length(run) - 1),
        lambda i: F.transform(F.sequence(F.lit(2), F.least(F.lit(LONGEST), F.char_length(run) - i + 1)), lambda k: F.substring(run, i, k)),
    )
    parts = F.concat(F.flatten(some), F.array(run))
    asked = runs.where(F.char_length(run) > 1).select("run", F.explode(F.array_distinct(parts)).alias("word"))
    asks = asked.groupBy("word").agg(F.count("*").alias("asks"))
    answers = asks.join(others, "word", "left").where(F.col("n").isNotNull() | (F.col("asks") > CROWD))
    known = skew_join(asked, answers, ["word"], "asks").where(F.col("n").isNotNull())
    known = known.groupBy("run").agg(F.collect_list("word").alias("words"), F.collect_list(-F.log(F.col("n") / F.lit(float(total)))).alias("costs"))

    @F.arrow_udf("array<string>")
    def split(run: pa.Array, words: pa.Array, costs: pa.Array) -> pa.Array:
        unknown = math.log(total) + math.log(10)
        rows = zip(run.to_pylist(), words.to_pylist(), costs.to_pylist(), strict=True)
        return pa.array([best_split(r, dict(zip(w or (), c or (), strict=True)) | prices, unknown) for r, w, c in rows], pa.list_(pa.string()))

    return runs.join(known, "run", "left").select("run", split("run", "words", "costs").alias("split"))


def url_tokens(urls: DataFrame, words: DataFrame, seeds: tuple[str, ...] = SEEDS) -> DataFrame:
    """Distinct (host, path, n, dense) with ``tokens``: the words of all its names."""

    @F.arrow_udf("array<string>")
    def names(host: pa.Array, path: pa.Array) -> pa.Array:
        return pa.array([names_in(*x) for x in zip(host.to_pylist(), path.to_pylist(), strict=True)], pa.list_(pa.string()))

    urls = durable(urls.withColumn("names", names("host", "path")), "urls")
    own = [c for c in urls.columns if c != "names"]
    parts = urls.select(*own, F.explode("names").alias("name"))
    used = durable(parts.groupBy("name").agg(F.count("*").alias("uses")).withColumn("run", F.regexp_replace("name", "^/", "")), "names")
    runs = split_runs(used.where("name <> '0'").select("run").distinct(), words, seeds)
    marked = F.when(F.col("name").startswith("/"), F.transform("split", lambda w: F.concat(F.lit("/"), w))).otherwise(F.col("split"))
    used = used.join(runs, "run", "left").select("name", "uses", F.when(F.col("name") == "0", F.array(F.lit("0"))).otherwise(marked).alias("split"))
    found = skew_join(parts, used, ["name"], "uses").groupBy(*own).agg(F.flatten(F.collect_list("split")).alias("tokens"))
    nameless = urls.where(F.size("names") == 0).select(*own, F.array().cast("array<string>").alias("tokens"))
    return durable(found.unionByName(nameless), "tokens")


def fit_names(tokens: DataFrame, seeds: tuple[str, ...] = SEEDS, strength: float = 100.0) -> tuple[float, DataFrame]:
    """Naive Bayes from ``tokens``, ``n`` (pages of the url) and ``dense`` (those that are dense with seeds): the
    classes' log odds (unwanted to wanted) and (token, uses, weight) with those of every token. Either class is smoothed
    towards the tokens' overall share by ``strength`` pseudo-tokens, so a token that says nothing has odds 0 however
    unequal the classes are."""
    seeded = F.arrays_overlap("tokens", F.array(*map(F.lit, seeds))) if seeds else F.lit(False)
    labelled = tokens.select("tokens", "n", F.when(seeded, F.col("n")).otherwise(F.col("dense")).alias("bad"))
    docs = labelled.agg(F.coalesce(F.sum("n"), F.lit(0)), F.coalesce(F.sum("bad"), F.lit(0))).first()
    counted = labelled.select(F.explode("tokens").alias("token"), "n", "bad")
    counted = durable(counted.groupBy("token").agg(F.count("*").alias("uses"), F.sum("n").alias("seen"), F.sum("bad").alias("bad")), "tokens")
    n, bad = counted.agg(F.coalesce(F.sum("seen"), F.lit(0)), F.coalesce(F.sum("bad"), F.lit(0))).first()
    share = F.lit(strength) * F.col("seen") / F.lit(float(max(n, 1)))
    weight = F.log((F.col("bad") + share) / F.lit(bad + strength)) - F.log((F.col("seen") - F.col("bad") + share) / F.lit(n - bad + strength))
    return math.log((docs[1] + 1) / (docs[0] - docs[1] + 99)), counted.select("token", "uses", weight.alias("weight"))


def url_odds(tokens: DataFrame, seeds: tuple[str, ...] = SEEDS, mute: tuple[str, ...] = ()) -> DataFrame:
    """(host, path, n, odds) of what ``url_tokens`` returns; weights are summed in their own order, so that runs agree.
    ``mute``: tokens that have no say (an ablation: the seeds label, the other words decide)."""
    prior, weights = fit_names(tokens, seeds)
    if mute:
        weights = weights.withColumn("weight", F.when(F.col("token").isin(*mute), 0.0).otherwise(F.col("weight")))
    each = skew_join(tokens.select("host", "path", F.explode("tokens").alias("token")), weights, ["token"], "uses")
    sums = each.groupBy("host", "path").agg(F.aggregate(F.array_sort(F.collect_list("weight")), F.lit(0.0), lambda a, x: a + x).alias("sum"))
    return tokens.join(sums, ["host", "path"], "left").select("host", "path", "n", (F.lit(prior) + F.coalesce("sum", F.lit(0.0))).alias("odds"))


def url_filter(pages: DataFrame, url: str = "url", html: str = "html", rules=RULES, seeds: tuple[str, ...] = SEEDS, mute: tuple[str, ...] = ()) -> DataFrame:
    """``pages`` with host, path, rule, verdict and odds (log odds of being unwanted, by the model)."""
    ship(pages.sparkSession)
    p = hidden(pages, "cm_")
    given = F.coalesce(F.col(f"`{url}`"), F.lit(""))
    rows = pages.withColumns({f"{p}host": host_of(given), f"{p}path": path_of(given)})
    urls = rows.groupBy(F.col(f"{p}host").alias("host"), F.col(f"{p}path").alias("path")).agg(F.count("*").alias("n"), F.count_if(dense(F.col(f"`{html}`"), seeds)).alias("dense"))
    judged = url_odds(url_tokens(urls, word_counts(pages, html), seeds), seeds, mute)
    rows = skew_join(rows, judged.select(*[F.col(c).alias(p + c) for c in judged.columns]), [f"{p}host", f"{p}path"], f"{p}n")
    rule, verdict = best_rule(F.col(f"{p}host"), F.col(f"{p}path"), rules)
    out = replaced(
        rows,
        host=F.col(f"{p}host"),
        path=F.col(f"{p}path"),
        rule=rule,
        verdict=F.coalesce(verdict, F.when(F.col(f"{p}odds") > 0, "block").otherwise("allow")),
        odds=F.col(f"{p}odds"),
    )
    return out.drop(*[c for c in out.columns if c.startswith(p)])
