"""The pipeline's stages, each against a brute-force version of it."""

import collections
import re

import corpus_pipeline
from capmatch.llm import quality_rules, queries
from test_operators import jaccard_truth, line_truth


def test_stages(spark, small, tmp_path):
    docs = spark.read.parquet(f"{small}/documents.parquet")
    columns = docs.columns
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES):
        before = {r["doc_id"]: r["text"] for r in docs.collect()}
        stage(spark, docs, small).write.parquet(str(tmp_path / name))
        docs = spark.read.parquet(str(tmp_path / name))
        after = {r["doc_id"]: r["text"] for r in docs.collect()}
        assert docs.columns[: len(columns)] == columns and docs.count() == len(after)
        assert k + 1 == len(corpus_pipeline.STAGES) or docs.columns == columns
        rows = sorted(before.items())
        if name == "quality_rules":
            judged = quality_rules.quality_rules(spark.createDataFrame(rows, "doc_id long, text string"))
            assert set(after) == {r["doc_id"] for r in judged.where("kept").collect()} and all(after[i] == before[i] for i in after)
        if name == "line_dedup":
            assert after == {i: t for i, _, _, t in line_truth(rows)}
        if name == "jaccard_join":
            groups = collections.defaultdict(set)
            for i, _, root in jaccard_truth(rows, 5, 80):
                groups[root].add(i)
            assert set(after) == set(groups)
        if name == "decontamination":
            bench = [r["text"] for r in spark.read.parquet(f"{small}/benchmark.parquet").collect()]
            grams = lambda t: {tuple(w[j : j + 10]) for w in [re.findall("[0-9a-z\x80-\U0010ffff]+", t.lower())] for j in range(len(w) - 9)}
            items = set().union(*map(grams, bench))
            hit = {i for i, t in rows if grams(t) & items}
            assert hit and all(after[i] == before[i] for i in before if i not in hit)
            assert all(not grams(after[i]) & items for i in after)
        if name == "mixing":
            assert all(r["taken"] > 0 for r in docs.collect()) and set(after) <= set(before)
    assert corpus_pipeline.run(spark, small).count() == docs.count()


def test_mixing_keeps_null_and_repeated_ids(spark, small):
    rows = [(None, "a b c", "en", "s", 5), (None, "d e", "en", "s", 3), (1, "f g", "en", "s", 3), (1, "f g", "en", "s", 3), (1, "h", "en", None, 1), (2, "i j", "en", None, 3)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    out = corpus_pipeline.mix_sources(spark, docs, small).collect()
    assert collections.Counter(tuple(r)[:5] for r in out) == collections.Counter(rows)
    assert all(r["size"] == len(r["text"].split()) for r in out)


def test_every_copy_has_a_position(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet")
    for out in (corpus_pipeline.mix_sources(spark, docs, small), queries.op6_mixing(spark, small)):
        rows = out.where("taken > 0").collect()
        assert any(r["taken"] > r["size"] for r in rows)
        assert all(len(r["positions"]) == -(-r["taken"] // r["size"]) and r["positions"][0] == r["position"] for r in rows)


ROWS = "doc_id long, text string, lang string, source string, n_chars long, n_lines string, size string, kept string, hits int, Target double"
GOOD = "Some words of an ordinary sentence that nobody would throw away, for it has what it needs. {} is another one, it ends as it should too."


def awkward():
    """Null and repeated ids, repeated rows, empty texts, clashing names."""
    text = [GOOD.format(f"This {w} {w}{k}") for k, w in enumerate(("first", "second", "third", "fourth", "fifth", "sixth"))]
    rows = [(None, text[0]), (None, text[0]), (1, text[1]), (1, text[1]), (1, text[2]), (2, text[1]), (3, None), (4, ""), (4, ""), (5, text[3] * 2000), (6, text[4]), (7, text[5])]
    return [(i, t, "en", "s" if i != 6 else None, 7, "a", "b", "c", 1, 2.0) for i, t in rows]


def test_stages_with_awkward_rows(spark, small):
    rows = awkward()
    docs = spark.createDataFrame(rows, ROWS)
    asides = ("n_lines", "size", "kept", "hits", "Target")
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, small)
        assert len({c.lower() for c in out.columns}) == len(out.columns)
        got = out.collect()
        assert stage(spark, docs.limit(0), small).count() == 0
        if name != "mixing":
            assert out.columns == docs.columns and all(tuple(r[c] for c in asides) == ("a", "b", "c", 1, 2.0) for r in got)
        pairs = collections.Counter((r["doc_id"], r["text"]) for r in got)
        given = collections.Counter((i, t) for i, t, *_ in rows)
        if name == "line_dedup":
            assert pairs == collections.Counter((i, t or "") for i, t, *_ in rows)
        if name == "jaccard_join":  # 2 goes for 1; a repeated row stays once; those without an id stay
            assert pairs == collections.Counter({k: 1 if k[0] is not None else n for k, n in given.items() if k[0] != 2})
        if name == "decontamination":
            assert pairs == given
        if name == "mixing":
            assert set(pairs) <= set(given) and all(n == given[k] for k, n in pairs.items()) and all(r["size"] > 0 for r in got)
