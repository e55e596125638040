import hashlib
import re
from collections import Counter

import pytest
from pyspark.sql import functions as F

import corpus_pipeline as cp
from growcp.llm import mixing, pii, quality_rules
from tests.llm.test_jaccard import brute
from tests.llm.test_native import brute_spans, brute_stats

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def odd(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet").limit(60).withColumn("row", F.lit("clash")).withColumn("kept", F.lit(3))
    more = spark.createDataFrame(
        [(None, "w " * 60 + "x", None, None, None), (5000, None, "en", None, 0), (5001, "a b c d e f g", "en", "src0", 13), (5001, "a b c d e f g", "en", "src0", 13), (5002, "A b c d e f g", None, "src1", 13), (5003, "mail a.b@c.de now", "en", "src1", 17)],
        "doc_id long, text string, lang string, source string, n_chars long",
    ).withColumn("row", F.lit("clash")).withColumn("kept", F.lit(3))
    return docs.unionByName(more).persist()


def test_columns_stay(spark, odd):
    for _, step in cp.STAGES[:-1]:
        assert step(spark, odd, SF).columns == odd.columns
        assert step(spark, odd.limit(0), SF).count() == 0
    assert cp.STAGES[-1][1](spark, odd.limit(0), SF).count() == 0


def test_quality_stage(spark, odd):
    labels = spark.read.parquet(f"{SF}/labels.parquet")
    rules = quality_rules.fit(odd, labels)
    judged = quality_rules.judge(odd, rules, [F.col("doc_id"), F.col("text")]).collect()
    want = Counter((r.doc_id, r.text) for r in judged if r.kept)
    got = Counter((r.doc_id, r.text) for r in cp.quality(spark, odd, SF).collect())
    assert got == want
    for r in judged:
        words, _, _, _, repeat = brute_stats(r.text or "")
        assert r.base_failed == (words < 50 or 100 * repeat > 50 * words)


def test_duplicate_stage(spark, odd):
    rows = [(r.doc_id, r.text) for r in odd.collect() if r.doc_id is not None]
    heads = {d for d, _, c in brute(rows) if d == c}
    got = Counter(r.doc_id for r in cp.near_duplicates(spark, odd, SF).collect())
    assert got == Counter({**{d: 1 for d in heads}, None: 1})


def test_duplicate_stage_with_ids_of_several_texts(spark):
    old, new, own = (" ".join(f"{w}{i}" for i in range(80)) for w in "xyz")
    near = lambda t: t + " more"
    rows = [(3, old), (7, near(old)), (7, new), (8, own), (8, near(own)), (8, own), (9, " "), (9, "  "), (9, " "), (4, near(new + " or"))]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = Counter((r.doc_id, r.text) for r in cp.near_duplicates(spark, docs, SF).collect())
    eight = [k for k in got if k[0] == 8]
    assert len(eight) == 1 and eight[0][1] in (own, near(own))
    assert got == Counter([(3, old), (4, near(new + " or")), *eight, (9, " "), (9, "  ")])
    docs = spark.createDataFrame([(3, old), (7, near(old)), (7, new), (7, own)], "doc_id long, text string")
    assert Counter(r.text for r in cp.near_duplicates(spark, docs, SF).collect()) == Counter([old, new, own])


def test_personal_data_stage(spark, odd):
    before = {(r.doc_id, r.source): r for r in odd.collect()}
    spans = {r.text: r.n for r in pii.find(odd, [F.col("text")]).select("text", F.size("spans").alias("n")).collect()}
    after = cp.personal_data(spark, odd, SF).collect()
    assert len(after) == odd.count()
    for r in after:
        old = before[r.doc_id, r.source].text
        if not spans[old]:
            assert r.text == old
        else:
            assert not brute_spans(r.text) and re.search(r"\[(EMAIL|IP|CARD|PHONE|CREDENTIAL)\]", r.text)
            assert r.n_chars == len(r.text)


def test_mixing_stage(spark, odd):
    keys = F.xxhash64("doc_id", "text")
    name = {r.key: (r.doc_id, r.text) for r in odd.select("doc_id", "text", keys.alias("key")).collect()}
    taken = Counter()
    for r in mixing.mix(odd.select(keys.alias("doc_id"), "text", "source")).collect():
        taken[*name[r.doc_id], r.source] += r.copies
    got = Counter((r.doc_id, r.text, r.source) for r in cp.mixed(spark, odd, SF).collect())
    assert got == Counter({k: n for k, n in taken.items() if n})


def test_token_stage(spark, odd):
    more = spark.createDataFrame([(6000, "caf\u00e9 \U0001f600 \u4f60\u597d  \n\t x\x00y", "en", "s", 9)], "doc_id long, text string, lang string, source string, n_chars long")
    docs = odd.select("doc_id", "text", "lang", "source", "n_chars").unionByName(more)
    want = Counter((r.doc_id, hashlib.sha256((r.text or "").encode()).hexdigest()) for r in docs.collect())
    got = cp.tokens(spark, docs, SF).collect()
    assert Counter((r.doc_id, r.decoded_sha256) for r in got) == want
    assert all(len(r.ids) == 4 * r.n_tokens and r.exact for r in got)


def test_whole_run(spark):
    rows = cp.run(spark, SF).collect()
    known = {r.doc_id for r in spark.read.parquet(f"{SF}/documents.parquet").collect()}
    assert rows and all(r.doc_id in known and len(r.ids) == 4 * r.n_tokens for r in rows)
    assert sorted(map(str, rows)) == sorted(map(str, cp.run(spark, SF).collect()))


def test_stages_take_long_texts_and_ties(spark):
    long_ = " ".join(f"w{i % 5000}x{i % 71}" for i in range(60_000))
    rows = [(1, long_, "en", "s", 1), (2, long_ + " end", "en", "s", 1), (3, long_ + " mail a@b.cc", "de", None, 1)] + [(4, "tie " * 70, "en", "t", 1)] * 3
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    kept = cp.near_duplicates(spark, docs, SF)
    assert Counter(r.doc_id for r in kept.collect()) == Counter([1, 4])
    assert cp.quality(spark, docs, SF).where("doc_id = 4").count() == 0
    clear = {r.doc_id: r.text for r in cp.personal_data(spark, docs, SF).collect()}
    assert clear[3] == long_ + " mail [EMAIL]" and clear[1] == long_
    words = sum(len(r.text.split()) for r in cp.mixed(spark, docs, SF).collect())
    assert words > 0 and cp.mixed(spark, docs, SF).columns == docs.columns
    assert all(r.exact for r in cp.tokens(spark, docs, SF).collect())


def test_run_leaves_only_the_last_stage(spark):
    import os

    from growcp.session import staging_root

    root = staging_root(spark).removeprefix("file:")
    before = set(os.listdir(root))
    out = cp.run(spark, SF)
    names = {x for d in set(os.listdir(root)) - before for x in os.listdir(f"{root}/{d}")}
    assert names == {"mixing"} and out.count() > 0
