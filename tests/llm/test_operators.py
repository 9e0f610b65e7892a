"""Corpus operators against brute force, on hostile small tables."""

import collections
import hashlib
import itertools
import math
import random
import re
import zlib

import pytest
import zstandard

from capmatch.llm import compression, decontaminate, jaccard_join, licences, line_dedup, mixing, pii, quality_rules, toxicity, url_filter
from capmatch.llm.common import held_out
from pyspark.sql import functions as F

BLANK = " \t\n\x0b\x0c\r"
WORD = "[^\x20\x09-\x0d]+"


def lower(x):
    return "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in x)


def digest(x):
    return hashlib.sha256(x.encode()).hexdigest()


def table(spark, rows, extra=False):
    """doc_id, text, source; with ``extra`` also columns named like outputs and internals."""
    if extra:
        rows = [(*r, "x", 1, "y", 2.0) for r in rows]
        return spark.createDataFrame(rows, "doc_id long, text string, source string, kept string, n_words int, cm_id string, score double").repartition(3)
    return spark.createDataFrame(rows, "doc_id long, text string, source string").repartition(3)


BASE = "the quick brown fox jumps over the lazy dog while seven wizards mix potions in a deep green valley of stones"
LONG_LINE = "This line is long enough to be counted as boilerplate in many documents"


def hostile():
    rng = random.Random(4)
    words = BASE.split()
    rows = [(0, None, None), (1, "", ""), (2, "   \n\t\n ", "b"), (3, BASE, "a"), (4, BASE, "a"), (5, BASE.upper(), None), (6, "one", "c"), (7, "one two three", "c"), (8, "One TWO three", "c")]
    rows += [(10 + i, f"{LONG_LINE}\n{' '.join(rng.sample(words, 12))}\n  {LONG_LINE.upper()} \r\nshort", "hot") for i in range(8)]
    rows += [(30 + i, " ".join(words[:i] + ["edit"] + words[i:]) * 3, "hot") for i in range(6)]
    rows.append((50, " ".join(rng.choice(words) for _ in range(30_000)), "big"))
    rows.append((51, "é" * 500 + " ÀÉ Straße \x85 \u00a0x", "uni"))
    rows += [(52, "dup\ndup\ndup\n" + BASE, "a"), (52, "dup\ndup\ndup\n" + BASE, "a")]
    return rows


def line_truth(rows, least=40, docs=5):
    holders = collections.defaultdict(list)
    for i, t, *_ in rows:
        for k in {lower(x.strip(BLANK)) for x in (t or "").split("\n")}:
            if len(k) >= least:
                holders[k].append(i)
    out = []
    for i, t, *_ in rows:
        lines = (t or "").split("\n")
        ids = {k: {x for x in own if x is not None} for k, own in holders.items()}
        n = {k: len(ids[k]) + sum(x is None for x in own) for k, own in holders.items()}
        kept = [x for x in lines if (k := lower(x.strip(BLANK))) not in holders or n[k] < docs or max(ids[k], default=None) == i]
        out.append((i, len(lines), len(lines) - len(kept), "\n".join(kept)))
    return sorted(out, key=str)


@pytest.mark.parametrize("extra", [False, True])
def test_line_dedup(spark, extra):
    out = line_dedup.line_dedup(table(spark, hostile(), extra))
    assert sorted((tuple(r) for r in out.select("doc_id", "n_lines", "n_dropped", "text").collect()), key=str) == line_truth(hostile())
    assert "source" in out.columns and not [c for c in out.columns if c.startswith("cm_") and c != "cm_id"]


def test_line_dedup_counts_documents_not_rows(spark):
    other = "Another line that is long enough to be counted, five documents hold it"
    rows = [(1, LONG_LINE, "s")] * 5 + [(2, f"{LONG_LINE}\nb", "s")]
    rows += [(k // 2, f"{other}\n{k}", "s") for k in range(8)] + [(None, other, "s"), (None, f"{other}\nx", "s"), (9, None, "s")]
    for case in (rows, [(None, LONG_LINE, "s")] * 6, [(k, f"{LONG_LINE}\n{LONG_LINE}", "s") for k in (3, 3, 4, 5, 6, 7, 7)]):
        out = line_dedup.line_dedup(table(spark, case)).select("doc_id", "n_lines", "n_dropped", "text").collect()
        assert sorted(map(tuple, out), key=str) == line_truth(case)


def test_line_dedup_empty(spark):
    assert line_dedup.line_dedup(table(spark, [])).count() == 0


def mix_truth(rows):
    sizes, total = collections.Counter(), collections.Counter()
    for i, t, s in rows:
        total[s] += len(re.findall(WORD, t or ""))
    order = sorted(total, key=lambda s: (s is None, s or ""))
    weight = {s: (3, 1, 2)[k % 3] for k, s in enumerate(order)}
    target, left, budget = {}, set(order), 1.5 * sum(total.values())
    while left:
        rest = budget - sum(target.values())
        over = [s for s in left if rest * weight[s] / sum(weight[x] for x in left) > 2 * total[s]]
        if not over:
            target |= {s: rest * weight[s] / sum(weight[x] for x in left) for s in left}
            break
        for s in over:
            target[s] = 2.0 * total[s]
            left.discard(s)
    return total, target, sizes


def test_mixing(spark):
    rows = [r for r in hostile() if r[0] != 52] + [(52, "dup " * 9, "a")] + [(200 + i, "w " * (3**i), f"src{i}") for i in range(8)]
    total, target, _ = mix_truth(rows)
    out = mixing.mix(table(spark, rows, True)).collect()
    taken = collections.Counter()
    for r in out:
        size = len(re.findall(WORD, next(t for i, t, _ in rows if i == r["doc_id"]) or ""))
        assert (r["size"], r["source_size"]) == (size, total[r["source"]]) and r["taken"] <= 2 * size
        assert abs(r["target"] - target[r["source"]]) < 1e-6
        taken[r["source"]] += r["taken"]
    assert all(abs(taken[s] - target[s]) <= 1 for s in total)
    at = [r["position"] for r in out if r["position"] is not None]
    assert at == sorted(at) and all(0 <= x < 1 for x in at)
    assert [tuple(r) for r in mixing.mix(table(spark, rows)).collect()] == [tuple(r) for r in mixing.mix(table(spark, rows)).collect()]
    again = rows + [(52, "other " * k, "a") for k in (3, 9, 9, 4)] + [(None, "no id", "a"), (None, "no id", "a"), (None, "nor this one", None)]
    first, second = (sorted(map(tuple, mixing.mix(table(spark, again).repartition(n)).collect()), key=str) for n in (2, 7))
    assert first == second and len(first) == len(again)
    assert mixing.mix(table(spark, [])).count() == 0
    assert [r["taken"] for r in mixing.mix(table(spark, [(1, None, None)])).collect()] == [0]


def luhn(x):
    return sum(sum(divmod(int(c) * (1 + k % 2), 10)) for k, c in enumerate(reversed(x))) % 10 == 0


PII = (
    ("email", r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", lambda v: True),
    ("ip", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", lambda v: all(int(x) <= 255 for x in v.split("."))),
    ("card", r"[0-9]([\x20-]?[0-9])+", lambda v: 16 <= len(re.sub("[^0-9]", "", v)) <= 19 and luhn(re.sub("[^0-9]", "", v))),
    ("phone", r"\+[0-9][\x20().0-9-]+[0-9]", lambda v: 8 <= len(re.sub("[^0-9]", "", v)) <= 15),
)


def test_pii(spark):
    rng = random.Random(8)
    parts = ["a@b.cc", "x.y@z", "me@mail.example.com_q@e.ff", "1.2.3.4", "1.2.3.4.5.6.7.8", "300.1.1.1", "000001.2.3.004", "4111 1111 1111 1111", "4111-1111-1111-1111", "4111  1111", "41111111111111111111", "+1 (372) 555-7739", "+12", "++1 22 33 44 55", "é€", "\n", "\x01", "4111\x011111 1111 1111", "-", " ", "3782 822463 10005", "GB82 WEST 1234 5698 7654 32", "IBAN DE89370400440532013000", "token 9f86d081884c7d659a2feaa0c55ad015"]
    texts = [None, "", "+" * 50, "1" * 60_000, "1 " * 30_000, "a" * 50_000 + "@", "a.b@" * 4000 + "c.d", "a@" + "b." * 20_000 + "c", "9.9.9.9 " * 3000]
    texts += ["".join(rng.choice(parts) for _ in range(rng.randint(1, 12))) for _ in range(300)]
    out = {r["doc_id"]: r for r in pii.pii_spans(table(spark, [(i, t, "s") for i, t in enumerate(texts)], True)).select("doc_id", "pii", pii.base_digest(F.col("pii")).alias("base"), pii.span_text(F.col("pii")).alias("spans")).collect()}
    for i, t in enumerate(texts):
        want = [f"{k}:{m.start()}:{m.end()}" for k, p, ok in PII for m in re.finditer(p, t or "") if ok(m.group())]
        got = out[i]["spans"].split(",") if out[i]["spans"] else []
        assert [x for x in got if x.split(":")[0] in ("email", "ip", "card", "phone")] == want, (i, (t or "")[:80])
        assert out[i]["base"] == digest(",".join(want))
        assert all((t or "")[s["start"] : s["end"]].replace("\x01", "?") == s["value"].replace("\x01", "?") or s["kind"] in ("card", "amex") for s in out[i]["pii"])
    kinds = {s["kind"] for r in out.values() for s in r["pii"]}
    assert {"iban", "secret"} <= kinds
    assert pii.pii_spans(table(spark, [])).count() == 0
    assert pii.redact(table(spark, [(1, "mail a@b.cc now", "s")])).first()["text"] == "mail [email] now"


def dice(a, b):
    a, b = set(a), set(b)
    return 2 * len(a & b) / (len(a) + len(b)) if a and b else 0.0


def test_license_scan(spark):
    lines = ["Released under the MIT License.", "released UNDER the mit license", "Released under the MIT License by me", "Licensed under the Apache License, Version 2.0.", "This work is licensed under the GNU General Public License, version 3.", "Copyright 2020. All rights reserved.", "nothing here at all"]
    grant = licences.TEMPLATES["mit-grant"]
    wrapped = "\n".join(grant[i : i + 60] for i in range(0, len(grant), 60))
    lines += ["Copyright 2020 Foo. All rights reserved.", "Well. Released under the MIT\nLicense. So it is; yes."]
    texts = [None, "", licences.TEMPLATES["mit-text"], licences.TEMPLATES["bsd-3-clause-text"], BASE, f"{BASE}\n{lines[1]}\n{BASE}", wrapped, f"intro\n\n{grant[:200]}\n{grant[200:]}\n\nend", " ".join(["license"] * 5000), *lines, *lines[:2]]
    out = {r["doc_id"]: r for r in licences.license_scan(table(spark, [(i, t, "s") for i, t in enumerate(texts)], True)).collect()}
    templates = {k: licences.template_bigrams(v) for k, v in licences.TEMPLATES.items()}
    for i, t in enumerate(texts):
        t = t or ""
        units = t.split("\n") + [p for p in re.split(r"\n[\x20\t\r]*\n", t) if "\n" in p] + ([t] if "\n" in t else [])
        best = max(((dice(licences.template_bigrams(u), b), [-ord(c) for c in k], k) for u in units for k, b in templates.items()), default=(0, [], None))
        if best[0] >= 0.8:
            assert abs(out[i]["dice"] - best[0]) < 1e-9, (i, t[:60], best)
            top = sorted(k for u in units for k, b in templates.items() if abs(dice(licences.template_bigrams(u), b) - best[0]) < 1e-9)
            assert out[i]["license"] == top[0]
        else:
            assert out[i]["license"] is None and out[i]["dice"] == 0.0
    assert licences.license_scan(table(spark, [])).count() == 0
    short = licences.license_scan(table(spark, [(1, "unlicense", "s"), (2, "so\nUnlicense!", "s"), (3, "x", "s"), (4, "x y", "s")]), templates={"one": "Unlicense", "x": "x"})
    assert sorted((r["doc_id"], r["license"], r["dice"]) for r in short.collect()) == [(1, "one", 1.0), (2, "one", 1.0), (3, "x", 1.0), (4, None, 0.0)]


def test_quality_rule_measures(spark):
    rows = hostile()
    out = collections.defaultdict(list)
    for r in quality_rules.quality_rules(table(spark, rows, True)).collect():
        out[r["doc_id"]].append(r)
    for i, t, _ in rows:
        words = re.findall(WORD, t or "")
        seen, repeats = set(), 0
        for x in (t or "").split("\n"):
            if x.strip(BLANK):
                repeats += x in seen
                seen.add(x)
        windows = collections.Counter(tuple(words[k : k + 5]) for k in range(len(words) - 4))
        inside = {j for k in range(len(words) - 4) if windows[tuple(words[k : k + 5])] > 1 for j in range(k, k + 5)}
        want = (len(words), sum(map(len, words)), sum(c in "#*$%&|<>" for c in t or ""), repeats, len(inside))
        for r in out[i]:
            assert tuple(r[f] for f in quality_rules.FEATURES[:5]) == want
            assert r["base_failed"] == (len(words) < 10 or 100 * len(inside) > 20 * len(words)) and not (r["base_failed"] and r["kept"])
    assert quality_rules.quality_rules(table(spark, [])).count() == 0
    kept = quality_rules.quality_filter(table(spark, rows, True))
    assert kept.columns == table(spark, rows, True).columns and 3 in {r["doc_id"] for r in kept.collect()}


def votes_by_hand(t):
    """The ten rules on one text, in plain Python."""
    t = t or ""
    words = re.findall(WORD, t)
    lines = [x for x in t.split("\n") if x.strip(BLANK)]
    windows = collections.Counter(tuple(words[k : k + 5]) for k in range(len(words) - 4))
    repeats = len({j for k in range(len(words) - 4) if windows[tuple(words[k : k + 5])] > 1 for j in range(k, k + 5)})
    n, body, nl = len(words), "".join(words), len(lines)
    share = lambda a, b: a / max(b, 1)
    some = lambda chars: sum(c in chars for c in body)
    upper, low = some("ABCDEFGHIJKLMNOPQRSTUVWXYZ"), some("abcdefghijklmnopqrstuvwxyz")
    variety, floor = share(len(set(words)), n), 0.55 if n <= 100 else 0.2 if n <= 1000 else 0.05
    dups = nl - len(set(lines))
    bad = [
        share(some("#*$%&|<>"), n) > 0.1, dups >= 3 and share(dups, nl) > 0.3, share(repeats, n) > 0.2, not 2.2 <= share(len(body), n) <= 14, upper > 0.4 * (upper + low),
        share(some("!?"), n) > 0.2, n >= 20 and share(some("0123456789"), len(body)) > 0.4, n >= 10 and variety < floor, n < 5, False,
    ]
    good = [False] * 7 + [n >= 20 and variety > 0.3, n >= 40, share(sum(x.rstrip(BLANK)[-1:] in tuple(".!?:;") for x in lines), nl) > 0.6]
    return "".join("-" if x else "+" if y else "." for x, y in zip(bad, good, strict=True))


def test_quality_verdicts_by_hand(spark, small):
    """Votes, expectation-maximisation over single documents and the verdict against a plain version."""
    rows = [(r["doc_id"], r["text"], "s") for r in spark.read.parquet(f"{small}/documents.parquet").collect()] + hostile()
    votes = [votes_by_hand(t) for _, t, _ in rows]
    good, right = 0.75, {(j, s): 0.85 for j in range(10) for s in "+-"}
    odds = lambda x: math.log(x / (1 - x))
    for _ in range(300):
        log = [odds(good) + sum((odds(right[j, s]) - odds(good)) if s == "+" else -(odds(right[j, s]) + odds(good)) for j, s in enumerate(v) if s != ".") for v in votes]
        p = [1 / (1 + math.exp(-x)) for x in log]
        good = min(max((sum(p) + 0.75 * 50) / (len(p) + 50), 0.6), 0.95)
        least = 2 * (1 - good) / (2 * (1 - good) + good)
        for j, s in right:
            at = [x if s == "+" else 1 - x for x, v in zip(p, votes, strict=True) if v[j] == s]
            right[j, s] = min(max((sum(at) + 0.85 * 50) / (len(at) + 50), good if s == "+" else max(0.6, least)), 0.999)
    want = sorted((i or -1, v, round(x, 6)) for (i, _, _), v, x in zip(rows, votes, p, strict=True))
    out = quality_rules.quality_rules(table(spark, rows)).collect()
    assert sorted((r["doc_id"] or -1, r["votes"], round(r["quality"], 6)) for r in out) == want
    assert all(r["kept"] == (not r["base_failed"] and r["quality"] >= 0.5) for r in out) and len({r["kept"] for r in out}) == 2
    report = quality_rules.rule_report(table(spark, rows)).collect()
    assert [(r["n_bad"], r["n_good"]) for r in report] == [tuple(sum(v[j] == s for v in votes) for s in "-+") for j in range(10)]
    assert all(abs(r["good"] - good) < 1e-6 and abs(r["bad_right"] - right[j, "-"]) < 1e-6 for j, r in enumerate(report))


def test_em_recovers_accuracies():
    import numpy as np

    rng = np.random.default_rng(2)
    n, right = 20_000, np.array([0.95, 0.9, 0.8])
    good = rng.random(n) < 0.8
    votes = np.full((n, 6), -1)
    for j, a in enumerate(right):  # three rules for defects, three for merits
        says = rng.random(n) < np.where(good, 0.8 * 0.05, 0.7)
        votes[says, j] = 0
        says = rng.random(n) < np.where(good, a, 1 - a)
        votes[says, 3 + j] = 1
    patterns, counts = np.unique(votes, axis=0, return_counts=True)
    p = quality_rules.fit_votes(patterns, counts.astype(float)).posterior(votes)
    assert ((p >= 0.5) == good).mean() > 0.93


def test_decontamination(spark):
    rng = random.Random(6)
    vocabulary = [f"w{i}" for i in range(12)]
    items = [(i, " ".join(rng.choice(vocabulary) for _ in range(rng.randint(8, 25)))) for i in range(40)]
    items += [(100, "Alpha BETA"), (101, "gamma"), (102, None), (103, "..."), (104, items[0][1]), (104, items[0][1])]
    texts = [None, "", "gamma", "x alpha, beta y", "ÀB gamma"]
    for _ in range(120):
        t = [rng.choice(vocabulary) for _ in range(rng.randint(0, 60))]
        src = items[rng.randrange(40)][1].split()
        k = rng.randrange(len(src))
        texts.append(" ".join(t[:20] + src[k:] + t[20:]).upper())
    texts.append(" ".join(rng.choice(vocabulary) for _ in range(20_000)))
    words = lambda t: re.findall("[^\x00-\x2f\x3a-\x60\x7b-\x7f]+", lower(t or ""))
    windows = collections.defaultdict(set)
    for i, t in items:
        x = words(t)
        for k in range(max(1, len(x) - 9) if x else 0):
            windows[tuple(x[k : k + 10])].add(i)
    sizes = set(map(len, windows))
    bench = spark.createDataFrame(items, "item_id long, text string")
    docs = table(spark, [(i, t, "s") for i, t in enumerate(texts)], True)
    docs = docs.withColumn("hits", F.lit("mine"))
    for block in (decontaminate.BLOCK_WORDS, 40):
        out = {r["doc_id"]: r for r in decontaminate.contamination(docs, bench, block_words=block).collect()}
        assert {r["hits"] for r in out.values()} == {"mine"}
        for i, t in enumerate(texts):
            x, hit, found = words(t), set(), set()
            for n in sizes:
                for k in range(len(x) - n + 1):
                    if got := windows.get(tuple(x[k : k + n])):
                        found |= got
                        hit |= set(range(k, k + n))
            r = out[i]
            assert (r["n_words"], r["n_hit"], r["n_items"], r["items_sha256"], r["contaminated"]) == (len(x), len(hit), len(found), digest(",".join(sorted(map(str, found)))), bool(hit))
    assert decontaminate.measure_hits(decontaminate.benchmark_hits(docs, bench.limit(0))).where("contaminated").count() == 0
    long_item = [(1, " ".join(f"a{i % 977}b{i % 13}" for i in range(5000)))]
    runs = [long_item[0][1].split()[k : k + n] for k, n in ((0, 10), (95, 30), (4990, 10), (170, 9), (185, 25))]
    giant = table(spark, [(k, "x " + " ".join(x) + " y", "s") for k, x in enumerate(runs)])
    giant = decontaminate.contamination(giant, spark.createDataFrame(long_item, "item_id long, text string"), block_words=100)
    assert sorted((r["doc_id"], r["n_hit"], r["n_items"]) for r in giant.collect()) == [(0, 10, 1), (1, 30, 1), (2, 10, 1), (3, 0, 0), (4, 25, 1)]
    clean = decontaminate.decontaminate(table(spark, [(1, "Keep this text. x alpha, beta! And this one too, all of it.", "s"), (2, "alpha beta", "s")]), bench)
    assert [tuple(r) for r in clean.collect()] == [(1, "Keep this text. x ! And this one too, all of it.", "s")]


def jaccard_truth(rows, k=4, percent=85):
    sets = collections.defaultdict(list)
    for i, t, *_ in rows:
        w = re.findall(WORD, lower(t or ""))
        sets[i].append(frozenset(tuple(w[j : j + k]) for j in range(len(w) - k + 1)) if len(w) >= k else frozenset([tuple(w)] if w else []))
    parent = {i: i for i in sets}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    flat = [(i, s) for i, own in sets.items() for s in own if s]
    for a, (i, s) in enumerate(flat):
        for j, t in flat[:a]:
            both = len(s & t)
            if 100 * both >= percent * (len(s) + len(t) - both):
                x, y = sorted((find(i), find(j)))
                parent[y] = x
    return sorted((i, len(s), find(i)) for i, own in sets.items() for s in own)


@pytest.mark.parametrize("k,percent", [(4, 85), (5, 80)])
def test_jaccard_join(spark, monkeypatch, k, percent):
    rng = random.Random(12)
    rows = hostile()
    words = [f"t{i}" for i in range(400)]
    passage = [rng.choice(words) for _ in range(60)]
    for g in range(8):
        base = [rng.choice(words) for _ in range(rng.randint(30, 120))]
        for m in range(rng.randint(1, 14)):
            copy = list(base)
            for _ in range(rng.randint(0, 4)):
                copy[rng.randrange(len(copy))] = rng.choice(words)
            rows.append((1000 + 100 * g + m, " ".join(copy), "s"))
    rows += [(3000 + i, " ".join(passage + [rng.choice(words) for _ in range(40)]), "s") for i in range(60)]
    monkeypatch.setattr(jaccard_join, "CHUNK_SHINGLES", 500)
    monkeypatch.setattr(jaccard_join, "COMMON_FROM", 4)
    monkeypatch.setattr(jaccard_join, "HOT_CLASSES", 8)
    monkeypatch.setattr(jaccard_join, "CHUNK_ROWS", 3)
    out = jaccard_join.jaccard_components(table(spark, rows, True), k=k, percent=percent)
    got = sorted((r["doc_id"], r["n_shingles"], r["component_id"]) for r in out.collect())
    assert got == jaccard_truth(rows, k, percent)


def test_jaccard_join_batches_bounded(spark, tmp_path, monkeypatch):
    key, noted = "spark.sql.execution.arrow.maxBytesPerBatch", str(tmp_path / "noted")
    before = spark.conf.get(key)

    def watched(made):
        def make(*args):
            rows = made(*args)

            def noting(batches):
                def each():
                    for b in batches:
                        with open(noted, "a") as f:
                            f.write(f"{b.nbytes}\n")
                        yield b

                return rows(each())

            return noting

        return make

    for name in ("_sketch_rows", "_prefix_rows", "_set_rows"):
        monkeypatch.setattr(jaccard_join, name, watched(getattr(jaccard_join, name)))
    docs = spark.range(0, 900, 1, 1).select(F.col("id").alias("doc_id"), F.expr("repeat(concat('w', id % 600, ' '), 4000)").alias("text"))
    out = jaccard_join.jaccard_components(docs)
    assert sorted((r["doc_id"], r["component_id"], r["copies"]) for r in out.collect()) == [(i, i % 600, 1 + (i % 600 < 300)) for i in range(900)]
    with open(noted) as f:
        sizes = [int(x) for x in f]
    assert sum(sizes) > 30_000_000 and max(sizes) <= 5_000_000
    assert spark.conf.get(key) == before


def test_jaccard_join_in_tiny_batches(spark, monkeypatch):
    monkeypatch.setattr(jaccard_join, "BATCH_BYTES", 300)
    rows = hostile()
    out = jaccard_join.jaccard_components(table(spark, rows, True))
    assert sorted((r["doc_id"], r["n_shingles"], r["component_id"]) for r in out.collect()) == jaccard_truth(rows)


def test_jaccard_join_without_documents(spark):
    assert jaccard_join.jaccard_components(table(spark, [])).count() == 0
    got = jaccard_join.jaccard_components(table(spark, [(1, None, None), (None, "a b", "s"), (2, "", "s")])).collect()
    assert sorted(((r["doc_id"], r["n_shingles"], r["component_id"]) for r in got), key=str) == [(1, 0, 1), (2, 0, 2), (None, 1, None)]


def test_url_filter(spark):
    urls = [None, "", "no scheme", "http://", "HTTP://WWW.Example.COM/en/x?q#z", "https://a.example.com/en", "https://a.example.com/en/", "http://x.net/es/1", "http://net/fr/", "http://xnet/fr/", "http://b.com", "http://b.com/", "http://a://b/c", "http://cheap-pills.example.org/en/1", "http://ththre.example.org/de/2?u=/fr/", "http://user@h.net/es/", "https://casinowin.example.org/en/3", "http://É.COM/"] + [f"http://site{i}.example.org/en/{i}" for i in range(60)] + [f"http://casino-win.example.org/p/{i}" for i in range(6)]
    html = "<p>casino win the site pills cheap words of the page</p><script>var x</script>"
    pages = spark.createDataFrame([(i, u, html if i % 3 else None, "v") for i, u in enumerate(urls)], "page_id long, url string, html string, verdict string")
    out = {r["page_id"]: r for r in url_filter.url_filter(pages).collect()}
    rules = [("allow", "com", "/"), ("block", "example.com", "/en/"), ("allow", "www.example.com", "/en/"), ("block", "net", "/es/"), ("block", "net", "/fr/")]
    for i, u in enumerate(urls):
        at = (u or "").find("://")
        rest = u[at + 3 :] if at >= 0 else ""
        host = lower(re.match("[^/?#]*", rest).group())
        path = re.match("[^/?#]*([^?#]*)", rest, re.S).group(1)
        fits = [r for r in rules if (host == r[1] or host.endswith("." + r[1])) and path.startswith(r[2])]
        best = max(fits, key=lambda r: len(r[1] + r[2]), default=None)
        r = out[i]
        assert (r["host"], r["path"], r["rule"]) == (host, path, best and best[1] + best[2]), u
        assert r["verdict"] == best[0] if best else r["verdict"] in ("allow", "block")
    assert out[13]["verdict"] == out[16]["verdict"] == "block" and out[14]["verdict"] == out[20]["verdict"] == "allow"
    assert url_filter.url_filter(pages.limit(0)).count() == 0


def test_url_filter_keeps_rare_words_and_tokens(spark):
    usual, bad = ["site", "example", "org", "/en", "0"], [["viagra", "example", "org", "/en", "0"], ["zebra", "quilt", "viagra", "org"]]
    urls = [f"http://site.example.org/en/{i}" for i in range(12_000)] + ["http://viagra.example.org/en/1", "http://zebraquilt.viagra.org/"]
    pages = spark.createDataFrame([(i, u, "filler " * 60_000 + "zebra quilt en" if i == 0 else "") for i, u in enumerate(urls)], "page_id long, url string, html string")
    seen = collections.Counter({t: 12_000 for t in usual}) + collections.Counter(t for ts in bad for t in ts)
    seen_bad = collections.Counter(t for ts in bad for t in ts)
    n, n_bad = seen.total(), seen_bad.total()
    weight = {t: math.log((seen_bad[t] + 100 * c / n) / (n_bad + 100)) - math.log((c - seen_bad[t] + 100 * c / n) / (n - n_bad + 100)) for t, c in seen.items()}
    odds = {r["page_id"]: r["odds"] for r in url_filter.url_filter(pages).collect()}
    assert len(odds) == len(urls)
    for i, tokens in enumerate([usual] * 12_000 + bad):
        assert abs(odds[i] - math.log(3 / (12_000 + 99)) - sum(weight[t] for t in tokens)) < 1e-6, (i, tokens)


def test_split_is_the_best_of_all():
    rng = random.Random(5)
    for _ in range(300):
        cost = {"".join(rng.choice("abc") for _ in range(rng.randint(1, 4))): rng.uniform(1, 9) for _ in range(12)}
        name = "".join(rng.choice("abc") for _ in range(rng.randint(1, 9)))
        price = lambda w: cost.get(w, 5 + len(w) * math.log(10))  # noqa: B023, E731
        ways = [[name[a:b] for a, b in zip((0, *c), (*c, len(name)))] for k in range(len(name)) for c in itertools.combinations(range(1, len(name)), k)]
        got = url_filter.best_split(name, cost, 5.0)
        assert "".join(got) == name and abs(sum(map(price, got)) - min(sum(map(price, w)) for w in ways)) < 1e-9
    long = "x" * 90
    assert url_filter.best_split(long, {long: 1.0}, 5.0) == [long]


def test_url_verdicts_by_hand(spark):
    """Words, splits, weak labels, naive Bayes and verdicts against a plain version."""
    seeds, joiners = url_filter.SEEDS, url_filter.JOINERS
    dull = "<p>" + "green river stone " * 30 + "</p><script>casino casino casino</script>"
    foul = "<p>" + "casino poker pills " * 4 + "green river </p><style>river</style>"
    pages = [(f"http://site{i}.example.org/en/{i}", dull) for i in range(40)] + [(f"http://greenriver{i}.example.org/fr/{i}", None) for i in range(20)]
    pages += [(f"https://zorgle.example.org/x/{i}", foul) for i in range(60)] + [("https://zorgle.example.org/", None), ("https://casino-win.example.org/p", None), ("https://casinowin.example.com/p", None)]
    pages += [("http://example.org/" + "q" * 3000, "word"), (None, foul), ("http://example.org/", None), ("http://example.org/", None)]
    words = collections.Counter()
    dense_at, n_at = collections.Counter(), collections.Counter()
    key = lambda u: re.match("[^:]*://([^/?#]*)([^?#]*)", u).groups() if u and "://" in u else ("", "")
    for u, html in pages:
        seen = re.findall("[^\\W\\d_]{2,}", re.sub("(?s)<(script|style)\\b.*?</\\1>|<[^>]*>", " ", html or "").lower())
        words.update(seen)
        hits = sum(w in seeds for w in seen)
        n_at[key(u)] += 1
        dense_at[key(u)] += hits >= 3 and hits >= 0.02 * len(seen)
    least = max(words.values()) // 10 + 1
    count = {**words, **{w: max(words[w], least) for w in {*seeds, *joiners}}}
    total = sum(count.values())
    cost = {w: -math.log(c / total) for w, c in count.items()}
    tokens = {}
    for host, path in n_at:
        names = url_filter.names_in(host, path)
        tokens[host, path] = [t for n in names for t in (["0"] if n == "0" else ["/" * n.startswith("/") + w for w in url_filter.best_split(n.lstrip("/"), cost, math.log(total) + math.log(10))])]
    bad_at = {k: n_at[k] if set(tokens[k]) & set(seeds) else dense_at[k] for k in n_at}
    seen, bad = collections.Counter(), collections.Counter()
    for k, ts in tokens.items():
        for t in ts:
            seen[t] += n_at[k]
            bad[t] += bad_at[k]
    n, n_bad, share = seen.total(), bad.total(), {t: 100 * c / seen.total() for t, c in seen.items()}
    weight = {t: math.log((bad[t] + share[t]) / (n_bad + 100)) - math.log((c - bad[t] + share[t]) / (n - n_bad + 100)) for t, c in seen.items()}
    prior = math.log((sum(bad_at.values()) + 1) / (len(pages) - sum(bad_at.values()) + 99))
    table_ = spark.createDataFrame([(i, u, h) for i, (u, h) in enumerate(pages)], "page_id long, url string, html string").repartition(3)
    for mute in ((), seeds):
        out = {r["page_id"]: r for r in url_filter.url_filter(table_, mute=mute).collect()}
        for i, (u, _) in enumerate(pages):
            want = prior + sum(weight[t] for t in tokens[key(u)] if t not in mute)
            assert abs(out[i]["odds"] - want) < 1e-6, (u, tokens[key(u)])
            assert out[i]["rule"] or out[i]["verdict"] == ("block" if want > 0 else "allow")
        by_url = {u: out[i]["verdict"] for i, (u, _) in enumerate(pages)}
        # A host without any seed word is known by the company it keeps, even where the seeds have no say.
        assert by_url["https://zorgle.example.org/"] == "block" and by_url["https://zorgle.example.org/x/1"] == "block"
        assert by_url["https://casino-win.example.org/p"] == ("allow" if mute else "block") or mute
        assert all(by_url[f"http://site{i}.example.org/en/{i}"] == "allow" for i in range(40)) and by_url[None] == "allow"


def labelled(spark, medium):
    return spark.read.parquet(f"{medium}/documents.parquet"), spark.read.parquet(f"{medium}/labels.parquet")


def auc(pairs):
    good, bad = [s for s, y in pairs if y], [s for s, y in pairs if not y]
    return sum((a > b) + 0.5 * (a == b) for a in good for b in bad) / (len(good) * len(bad))


def test_compression_classifier(spark, medium):
    docs, labels = labelled(spark, medium)
    model = compression.fit_quality(docs, labels, ~held_out(F.col("id"), 5, 0))
    out = compression.quality_score(docs, model).join(labels, "doc_id").select("doc_id", "score", "predicted", "quality").collect()
    held = [(r["score"], r["quality"]) for r in out if zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0]
    assert auc(held) > 0.93 and all(0 <= r["score"] <= 1 and r["predicted"] == (r["score"] >= 0.3) for r in out)
    odd = compression.quality_score(table(spark, hostile(), True), model).collect()
    assert len(odd) == len(hostile()) and all(0 <= r["score"] <= 1 for r in odd)
    none = compression.fit_quality(docs, labels.limit(0), F.lit(True))
    assert {round(r["score"], 6) for r in compression.quality_score(docs.limit(5), none).collect()} == {0.5}
    one = compression.fit_quality(docs, labels.where("quality = 1"), F.lit(True))
    assert len({r["score"] for r in compression.quality_score(docs.limit(5), one).collect()}) == 1 and one.share > 0.9
    assert compression.quality_score(docs.limit(0), model).count() == 0
    # By hand: compressed sizes of whole texts in blocks, the curve over their difference.
    sizes = [zstandard.ZstdCompressor(compression.LEVEL, dict_data=zstandard.ZstdCompressionDict(d), write_content_size=False, write_checksum=False, write_dict_id=False) for d in (model.good, model.bad)]
    for r in odd + compression.quality_score(docs.limit(50), model).collect():
        body = (r["text"] or "").encode()
        if body:
            a, b = (sum(len(z.compress(body[i : i + 128])) for i in range(0, len(body), 128)) for z in sizes)
            assert abs(r["difference"] - (b - a) / (a + b)) < 1e-12
            assert abs(r["score"] - 1 / (1 + math.exp(-(model.curve[0] + 20 * model.curve[1] * (b - a) / (a + b))))) < 1e-9
        else:
            assert r["difference"] is None and r["score"] == model.share


def test_toxicity(spark, medium):
    docs, labels = labelled(spark, medium)
    model = toxicity.fit_toxicity(docs, labels, ~held_out(F.col("id"), 3, 1))
    out = toxicity.toxicity_score(docs, model).join(labels, "doc_id").select("doc_id", "score", "predicted", "toxic").collect()
    held = [(r["score"], r["toxic"]) for r in out if zlib.crc32(str(r["doc_id"]).encode()) % 3 == 1]
    assert auc(held) > 0.85 and all(0 <= r["score"] <= 1 and r["predicted"] == (r["score"] >= 0.7) for r in out)
    odd = toxicity.toxicity_score(table(spark, hostile(), True), model).collect()
    assert len(odd) == len(hostile()) and len({r["score"] for r in odd if r["doc_id"] in (0, 1, 2)}) == 1
    none = toxicity.fit_toxicity(docs, labels.limit(0), F.lit(True))
    assert {round(r["score"], 6) for r in toxicity.toxicity_score(docs.limit(5), none).collect()} == {0.1}


def test_toxicity_features_and_trees_by_hand():
    import numpy as np

    seeds, second = toxicity.SEED_WORDS, toxicity.SECOND_PERSON
    text = "You are an IDIOT, truly id1ot!! the m.o.r.o.n said #no to zorp and Zorp; tu es stupid"
    words = re.findall("[a-z]+", text.lower())
    learned = {"zorp": 2.5}
    hits = [i for i, w in enumerate(words) if w in seeds or w in learned]
    near = sum(any(w in second for w in words[max(0, i - 3) : i + 4]) for i in hits)
    got = dict(zip(toxicity.FEATURES, toxicity.features(text, learned), strict=True))
    assert got["near_second_person"] == near / len(hits) and got["learned_density"] == 100 * 2 / len(words)
    assert got["log_words"] == math.log1p(len(words)) and got["learned_distinct"] == 1 and abs(got["learned_weight"] - 5 / math.sqrt(len(words))) < 1e-12
    assert got["seed_density"] == 100 * sum(w in seeds for w in words) / len(words) and got["second_person_density"] == sum(w in second for w in words) / len(words)
    assert got["shouts"] == 2 / len(words) and got["symbols"] == 1 / len(words) and got["masked_hits"] == math.log1p(2)
    assert got["capitals"] == sum(c.isupper() for c in text) / sum(c.isalpha() for c in text)
    rng = np.random.default_rng(3)
    x = rng.normal(size=(400, 4))
    y = (x[:, 0] + (x[:, 1] > 0.3) * x[:, 2] + rng.normal(size=400) / 3 > 0).astype(float)
    model = toxicity.fit_trees(x, y, trees=12)

    def walk(row):
        total = model.base
        for feature, cut, leaf in model.splits:
            node = 0
            while node < len(feature):
                j = feature[node]
                node = 2 * node + 1 + int((model.edges[j] <= row[j]).sum() > cut[node])
            total += leaf[node - len(feature)]
        return total

    assert np.allclose(model.raw(x), [walk(r) for r in x])
    # The first tree's leaves: sums of gradients over sums of curvatures in the leaf.
    p = y.mean()
    first = toxicity.fit_trees(x, y, trees=1)
    of = np.round(first.raw(x) - first.base, 12)
    for value in set(of.tolist()):
        inside = of == value
        assert abs(value - 0.15 * (y[inside] - p).sum() / (inside.sum() * p * (1 - p) + 2.0)) < 1e-9
    assert ((1 / (1 + np.exp(-toxicity.fit_trees(x, y).raw(x))) > 0.5) == y).mean() > 0.9


def test_toxicity_without_rows(spark, medium):
    docs, labels = labelled(spark, medium)
    model = toxicity.fit_toxicity(docs, labels.limit(0), F.lit(True))
    assert toxicity.toxicity_score(docs.limit(0), model).count() == 0
    extra = toxicity.toxicity_score(table(spark, [(None, None, "s"), (1, "", "s")], True), model)
    assert {r["score"] for r in extra.collect()} == {0.1} and extra.columns.count("score") == 1


def test_isotonic_is_monotone():
    import numpy as np

    rng = np.random.default_rng(1)
    raw = rng.normal(size=500)
    y = (rng.random(500) < 1 / (1 + np.exp(-2 * raw))).astype(float)
    at, value = toxicity.isotonic(raw, y)
    assert (np.diff(at) > 0).all() and (np.diff(value) >= 0).all()
