"""The trigram model over coded words."""

from collections import Counter
from math import log

from pyspark.sql import functions as F

from seqphrase.operators import ngram_lm


def test_codes_keep_place_and_emptiness(spark):
    known = ngram_lm.words_by_code(spark.createDataFrame([("a", 3), ("b", 2), ("é", 2)], "word string, cnt bigint"))
    assert known == ["<s>", "<unk>", "a", "b", "é"]
    df = spark.createDataFrame([(1, ["a", "q", "é"]), (2, []), (3, None), (4, ["b"])], "id int, words array<string>").coalesce(1)
    got = {r["id"]: r["codes"] for r in ngram_lm.coded(df, known, ["id"]).collect()}
    assert got == {1: [2, 1, 4], 2: [], 3: [], 4: [3]}
    tri = ngram_lm.trigram_rows(ngram_lm.coded(df, known, ["id"]), ["id"])
    counts = ngram_lm.spelled(tri.groupBy("tri").agg(F.count(F.lit(1)).alias("c3")), known)
    assert sorted((r["w1"], r["w2"], r["w3"]) for r in counts.collect()) == [("<s>", "<s>", "a"), ("<s>", "<s>", "b"), ("<s>", "a", "<unk>"), ("a", "<unk>", "é")]


def test_scores_need_no_words_in_a_shuffle(spark):
    df = spark.createDataFrame([(1, ["a", "b", "a", "b"]), (2, ["b", "zz"])], "id int, words array<string>")
    known = ["<s>", "<unk>", "a", "b"]
    rows = ngram_lm.trigram_rows(ngram_lm.coded(df, known, ["id"]), ["id"])
    scored = ngram_lm.TrigramModel(rows).score(rows)
    a, b, c, d = ngram_lm.LAMBDAS
    got = sorted((r["id"], round(r["logp"], 9)) for r in scored.collect())
    one = lambda c3, c12, c23, c2, c1: round(log(a * c3 / c12 + b * c23 / c2 + c * c1 / 6 + d / 4), 9)
    assert got == sorted([(1, one(1, 2, 1, 2, 2)), (1, one(1, 1, 2, 2, 3)), (1, one(1, 1, 1, 2, 2)), (1, one(1, 1, 2, 2, 3)), (2, one(1, 2, 1, 2, 3)), (2, one(1, 1, 1, 2, 1))])
    plan = rows.groupBy("tri").count()._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange") == 1 and "collect_list" not in plan


def test_one_count_of_pairs_serves_both_orders(spark):
    """Counts by definition, from words; pairs that only end a row or only start one are among them."""
    texts = [["a", "b", "a", "b"], ["b", "zz"], ["b"], [], None, ["b", "a"]]
    known = ["<s>", "<unk>", "a", "b"]
    df = spark.createDataFrame(list(enumerate(texts)), "id int, words array<string>")
    model = ngram_lm.TrigramModel(ngram_lm.trigram_rows(ngram_lm.coded(df, known, []), []))
    lines = [[0, 0, *[known.index(w) if w in known else 1 for w in t]] for t in texts if t]
    trigrams = [(x[i], x[i + 1], x[i + 2]) for x in lines for i in range(len(x) - 2)]
    pair = lambda x, y: (x << ngram_lm.BITS) + y
    assert {r["w12"]: r["c12"] for r in model.c12.collect()} == Counter(pair(x, y) for x, y, _ in trigrams)
    assert {r["w23"]: r["c23"] for r in model.c23.collect()} == Counter(pair(y, z) for _, y, z in trigrams)
    assert {r["w2"]: r["c2"] for r in model.c2.collect()} == Counter(y for _, y, _ in trigrams)
    assert {r["w1"]: r["c1"] for r in model.c1.collect()} == Counter(z for _, _, z in trigrams)
    assert model.pairs.count() < model.c12.count() + model.c23.count()
