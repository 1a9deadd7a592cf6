"""Open text in packs against the passes over rows, and the parts that leave untouched sentences alone."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from seqphrase.crf import inference
from seqphrase.operators import compound, surface
from seqphrase.plans import models

TAGS = ["Neu", "Nes", "Nep", "Neqa", "Neqb", "Nf", "DM", "PM", "Na", "Di", "VH"]
WORDS = ["大", "小", "半", "一", "如", "看", "了", "甲", "乾", "淨", "三", "貨物", "of", "a", "甲乙丙"]


def sentences(seed, n=400):
    rng = np.random.default_rng(seed)
    return [[(str(rng.choice(WORDS)), str(rng.choice(TAGS))) for _ in range(int(rng.integers(0, 14)))] for _ in range(n)]


@pytest.mark.parametrize("seed", range(4))
def test_tokens_without_steps_are_those_of_the_steps(seed):
    for s in [*sentences(seed), [("如", "P"), ("夢", "Na"), ("如", "P"), ("幻", "VH")], [("三", "Neu"), ("件", "Nf"), ("三", "Neu")]]:
        assert compound.compounds_of(s, compound.REDUPLICATED) == compound.construct(s, compound.REDUPLICATED)[0]


@pytest.mark.parametrize("seed", range(4))
def test_only_sentences_with_a_compound_are_touched(seed):
    given = sentences(seed)
    flat = [t for s in given for t in s]
    forms, tags = np.array([WORDS.index(f) for f, _ in flat]), np.array([TAGS.index(p) for _, p in flat])
    offsets = np.concatenate([[0], np.cumsum([len(s) for s in given])])
    want = [i for i, s in enumerate(given) if compound.construct(s, compound.REDUPLICATED)[1]]
    assert compound.touched(forms, WORDS, tags, TAGS, offsets, compound.REDUPLICATED).tolist() == want and 0 < len(want) < len(given)


@pytest.mark.parametrize("most", [3, 1 << 40])
def test_joint_numbers_decode_as_scores(most):
    rng = np.random.default_rng(5)
    e, tr, n = rng.integers(-most, most, (40, 6, 5)), rng.integers(-most, most, (5, 5)), rng.integers(0, 7, 40)
    path, score = inference.best_path_arrays(e, tr, n)
    again, same = inference.best_path_arrays(e.astype(float), tr.astype(float), n)
    assert path.tolist() == again.tolist() and score.tolist() == same.tolist()


def by_rows(pieces, spark, sf_dir):
    """The passes over rows, as ``parse`` has them."""
    keep = ["source", "sent_no"]
    tagged = models.tag_model(spark, sf_dir).decode(models.word_ids(pieces, models._system(spark, sf_dir), "forms", [*keep, "forms"]), [*keep, "forms"])
    done = models.parsed(tagged.select(*keep, models.pairs("forms", "tags").alias("words")), spark, sf_dir, keep)
    inside = F.aggregate("spans", F.lit(0), lambda a, s: a + s["end"] - s["start"])
    return done.select("source", F.size("tokens").alias("tokens"), F.size(F.filter("tokens", lambda t: F.size(t["parts"]) > 0)).alias("compounds"), F.size("spans").alias("phrases"), inside.alias("covered"))


def test_packs_count_as_rows_and_forms_stay_in_them(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("source", "text")
    more = spark.createDataFrame([("x", "半新半舊。三件貨三"), (None, "a 12 of 3. a 12 of 3."), ("x", ""), ("x", None)], "source string, text string")
    pieces = surface.split_sentences(docs.unionByName(more)).select("source", "sent_no", F.col("words").alias("forms"))
    packed = models.coverage(pieces, "source", spark, sf_dir)
    assert packed.columns == ["source", *models.COUNTS] and "b#" in packed._jdf.queryExecution().optimizedPlan().toString()
    order = lambda df: sorted(map(tuple, df.collect()), key=repr)
    rows = by_rows(pieces, spark, sf_dir)
    assert order(packed) == order(rows) and packed.where("compounds > 0").count()
    assert order(models.covered_by(packed, "source")) == order(models.covered_by(rows, "source"))
