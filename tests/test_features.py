"""Feature ids of Arrow batches against the native ones, batches against single sentences, and how the work is dealt out."""

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from seqphrase.crf import templates
from seqphrase.crf.model import Batch, CRFModel, Weights, labelled, objective_of, objective_part, sequences
from seqphrase.plans import models

WORDS = {"銀行": "Na", "a": "Nb_Nc", "ab": "X"}


@pytest.fixture(scope="module")
def odd(spark):
    rows = [
        (1, ["a", "ab", None, "。x", "zz", ""], "銀行12三。,ab行行", [("a", "Na"), ("a", None), ("", "DE"), (None, "Na"), ("", "DM"), ("", "Nb")]),
        (2, None, None, None),
        (3, [], "", None),
        (4, ["a" * 40, "ü" * 50, "x"], "𝒳ab" * 20 + "行銀銀", [("x" * 33, "Na"), ("y", "A" * 70)]),
    ]
    return spark.createDataFrame(rows, "id int, w array<string>, t string, tok array<struct<form:string,pos:string>>")


def collected(df):
    return {r["id"]: r["ids"] for r in df.select("id", "ids").collect()}


def test_ids_equal_the_native_ones(odd):
    native = lambda items, parts: collected(models.with_ids(items, parts))
    assert collected(models.word_ids(odd, WORDS, "w", ["id"])) == native(models.word_items(odd.withColumn("k", F.col("w")), WORDS, "w", ["id"]), templates.TAG)
    assert collected(models.char_ids(odd, WORDS, "t", ["id"])) == native(models.char_items(odd, WORDS, "t", ["id"]), templates.SEGMENT)
    assert collected(models.token_ids(odd, "tok", ["id"])) == native(odd.select("id", models.token_items(F.col("tok")).alias("items")), templates.CHUNK)


def test_sentences_are_dealt_over_all_tasks(spark, sf_dir):
    assert models.gold(spark, sf_dir).rdd.getNumPartitions() >= spark.sparkContext.defaultParallelism


def test_candidates_stay_in_their_row(spark, sf_dir):
    words = models.words_of("tags", "plain")
    for tags in (["S", "B1", "E", "M", "B1"], ["B1", "B1", "B2", "E", "S"], ["E", "M", "S", "B3", "M"]):
        row = spark.createDataFrame([("甲乙丙丁戊", tags)], "plain string, tags array<string>").select(words.alias("w")).first()
        assert models.words_cut("甲乙丙丁戊", tags) == row["w"]


def given(seed):
    rng = np.random.default_rng(seed)
    ids = [[[int(rng.integers(0, 5)), 5 + int(rng.integers(0, 3))] for _ in range(int(rng.integers(0, 5)))] for _ in range(40)]
    gold = [[int(rng.integers(0, 3)) for _ in s] for s in ids]
    model = CRFModel(["a", "b", "c"], Weights(np.arange(8), rng.normal(size=(8, 3)), rng.normal(size=(3, 3))))
    return model, ids + ids, gold + gold


@pytest.mark.parametrize("seed", range(3))
def test_batches_equal_single_sentences(seed):
    model, ids, gold = given(seed)
    kind = pa.list_(pa.list_(pa.int32()))
    batch = lambda rows: Batch(*sequences(pa.array(rows, kind)))
    assert len(batch(ids).lengths) <= len(ids) // 2  # equal sentences are taken once
    tags, score = model.best(batch(ids))
    many = model.nbest_rows(ids, 4)
    for i, s in enumerate(ids):
        one = model.best(batch([s]))
        assert tags[i].as_py() == one[0][0].as_py() and score[i].as_py() == one[1][0].as_py()
        assert many[i] == model.nbest_rows([s], 4)[0]
        assert many[i][0]["score"] == score[i].as_py() and model.nbest_rows([s], 1)[0][0]["loglik"] == many[i][0]["loglik"]
    value, state, trans = objective_of(model.weights, *labelled(pa.array(ids, kind), pa.array(gold, pa.list_(pa.int32()))))
    parts = [objective_part(model.weights, [s], [g]) for s, g in zip(ids, gold)]
    assert value == pytest.approx(sum(p[0] for p in parts))
    assert np.allclose(state, sum(p[1] for p in parts)) and np.allclose(trans, sum(p[2] for p in parts))


def test_products_that_underflow_are_summed_exactly():
    from seqphrase.crf import inference

    e, tr = np.array([[[0.0, -2000.0], [-5000.0, 0.0]]]), np.array([[0.0, -3000.0], [0.0, 0.0]])
    z = inference.forward(e, tr, np.array([2]))[1][0]
    assert z == pytest.approx(-2000.0, abs=1e-6)
    assert np.isfinite(inference.posteriors(e, tr, np.array([2]))[1]).all()
