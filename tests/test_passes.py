"""How often sentences pass through Python, and array forms against row forms."""

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from seqphrase.crf.model import labelled, objective_of, prepared, unpacked, used_features
from seqphrase.operators import align
from seqphrase.plans import experiments, models

from tests.test_features import given


def passes(df):
    return df._jdf.queryExecution().optimizedPlan().toString().count("MapInArrow")


def test_all_sizes_of_the_joint_choice_share_a_pass(spark, sf_dir):
    assert passes(models.ablation_nbest(spark, sf_dir)) == 1


def test_choice_over_arrays(spark):
    totals = [[-3.0, -1.0000004, -1.0, -1.0000016], [-2.0], [-1.0000005, -1.0000004], [-1.5, -1.5, -1.0], [-0.1234565, -0.1234564]]
    rows = [(i, [(k + 1, x) for k, x in enumerate(t)]) for i, t in enumerate(totals)]
    df = spark.createDataFrame(rows, "id int, c array<struct<rank:int,total:double>>")
    offsets = np.concatenate([[0], np.cumsum([len(t) for t in totals])])
    for n in (1, 2, 3, 4):
        want = {r["id"]: r["rank"] for r in align.joint_best(df.withColumn("c", F.slice("c", 1, n)), "c", ["id"]).select("id", "best.rank").collect()}
        got = align.best_of(np.concatenate(totals), offsets, n) - offsets[:-1] + 1
        assert got.tolist() == [want[i] for i in range(len(totals))]


def test_words_are_cut_in_arrays():
    rng = np.random.default_rng(3)
    texts = ["", None, "甲a乙", "𝒳ü丁", ""] + ["".join(rng.choice(list("甲乙aü𝒳"), int(rng.integers(0, 6)))) for _ in range(50)]
    tags = [rng.choice(models.POSITION_TAGS, len(t or "")).tolist() for t in texts]
    at = models.words_cut_arrays(pa.array(["zz", *texts]).slice(1), pa.array(tags, pa.list_(pa.string())))
    assert at.to_pylist() == [cut(t or "", x) for t, x in zip(texts, tags)]


def cut(text, tags):
    words, open_ = [], ""
    for c, t in zip(text, tags):
        if open_ and t in ("B1", "S"):
            words.append(open_)
            open_ = ""
        open_ += c
        if t in ("E", "S"):
            words.append(open_)
            open_ = ""
    return [*words, open_] if open_ else words


@pytest.mark.parametrize("seed", range(2))
def test_packed_sentences_train_as_rows(spark, seed):
    model, ids, gold = given(seed)
    df = spark.createDataFrame(list(zip(ids, gold)), "ids array<array<int>>, labels array<int>").repartition(3)
    packed = prepared(df)
    kept = list(unpacked([pa.record_batch([pa.array([bytes(r["b"]) for r in packed.collect()])], names=["b"])]))
    parts = [objective_of(model.weights, batch, labels) for batch, labels in kept]
    value, state, trans = objective_of(model.weights, *labelled(pa.array(ids, pa.list_(pa.list_(pa.int32()))), pa.array(gold, pa.list_(pa.int32()))))
    assert sum(len(batch.lengths) for batch, _ in kept) < len(ids) and sum(batch.times.sum() for batch, _ in kept) == len(ids)
    assert sum(p[0] for p in parts) == pytest.approx(value)
    assert np.allclose(sum(p[1] for p in parts), state) and np.allclose(sum(p[2] for p in parts), trans)
    counts = {r["feat"]: r["count"] for r in used_features(packed).collect()}
    assert counts == {f: sum(x == f for s in ids for p in s for x in p) for f in {x for s in ids for p in s for x in p}}


def test_joint_choice_takes_one_pass(spark, sf_dir):
    assert passes(models.joint_best(spark, sf_dir)) == 1


def test_parse_takes_three_passes(spark, sf_dir):
    assert passes(models.parse(spark, sf_dir)) == 3


def test_full_training_packs_in_the_pass_that_makes_ids(spark, sf_dir):
    rows = models.segment_rows(spark, sf_dir, source=models.gold_of(spark, sf_dir, "train"), keep=["labels"])
    assert passes(prepared(rows)) == 1


def test_full_tagger_training_packs_in_the_pass_that_makes_ids(spark, sf_dir):
    rows = models.tag_rows(spark, sf_dir, source=models.gold_of(spark, sf_dir, "train"), keep=["labels"])
    assert passes(prepared(rows)) == 1


def test_given_words_take_three_passes(spark, sf_dir):
    assert passes(models.given_words(spark, sf_dir, "test")) == 3


def test_open_text_takes_three_passes(spark, sf_dir):
    assert passes(experiments.open_text(spark, sf_dir)) == 3


def test_packed_windows_are_weighed_by_groups_of_templates(spark):
    from seqphrase.crf.model import Weights, sequences

    rng = np.random.default_rng(11)
    ids = [[[int(x) + 10 * k for k, x in enumerate(rng.integers(0, 3, 9))] for _ in range(n)] for n in rng.integers(0, 8, 200)]
    gold = [rng.integers(0, 3, len(s)).tolist() for s in ids]
    column, labels = pa.array(ids, pa.list_(pa.list_(pa.int32()))), pa.array(gold, pa.list_(pa.int32()))
    batch, flat = labelled(column, labels)
    packed, kept = batch.compact(flat)
    weights = Weights(np.arange(100), rng.normal(size=(100, 3)), rng.normal(size=(3, 3)))
    assert packed.windows is None and all(len(c) <= len(w) for c, w in packed.combinations()) and len(packed.combinations()) == 3
    for columns in (None, [0, 2, 5], [8]):
        want, got = (objective_of(weights, b.only(columns), g) for b, g in ((batch, flat), (packed, kept)))
        assert all(np.allclose(a, b) for a, b in zip(want, got))


def test_segmenter_packs_hold_groups_of_templates(spark, sf_dir):
    rows = models.segment_rows(spark, sf_dir, source=models.gold_of(spark, sf_dir, "test"), keep=["labels"])
    kept = list(unpacked(prepared(rows).toArrow().to_batches()))
    assert kept and all(batch.windows is None and len(batch.combinations()) > 1 for batch, _ in kept)
