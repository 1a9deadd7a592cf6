"""Experiments and the parts made for them, against hand-made answers."""

import unicodedata

import numpy as np
from pyspark.sql import functions as F

from seqphrase.crf import templates
from seqphrase.crf.model import CRFTrainer
from seqphrase.functions import chars, codecs
from seqphrase.operators import audit, compound, evaluate, surface


def test_normalisation_gate_covers_all_that_nfc_changes(spark):
    points = [c for c in range(0x80, 0x30000) if not 0xD800 <= c < 0xE000 and unicodedata.normalize("NFC", chr(c)) != chr(c)]
    pairs = ["e\u0301", "\u1100\u1161", "\uac00\u11a8", "\u0374", "\u2fa1d", "plain", "\u1025\u102e"]
    texts = [chr(c) for c in points] + pairs
    rows = spark.createDataFrame(list(enumerate(texts)), "id int, text string")
    got = {r["id"]: r["out"] for r in chars.normalize_text(rows, "text", variants={}, out="out").select("id", "out").collect()}
    assert all(got[i] == unicodedata.normalize("NFC", t) for i, t in enumerate(texts))
    clean = spark.createDataFrame([("plain words 1234 and 中文",)], "text string")
    assert not clean.select(F.col("text").rlike(chars.unstable())).first()[0]


def test_no_pair_crosses_a_break(spark):
    rows = spark.createDataFrame([([("甲", "Na"), ("三", "Neu"), ("乙", "Na"), ("丙", "Na")],)], "tokens array<struct<form:string,pos:string>>")
    words = rows.select(audit.without_tags("tokens").alias("words"))
    assert [(r["w1"], r["w2"], r["cnt"]) for r in surface.ngram_counts(words, 2).collect()] == [("乙", "丙", 1)]


def test_doubled_words_need_the_lexicon():
    pieces = [("高", "VH"), ("高", "VH"), ("興興", "VH")]
    assert [t[0] for t in compound.construct(pieces, {"高興": ["VH"]})[0]] == ["高高興興"]
    assert len(compound.construct(pieces, {})[0]) == 3


def test_distributed_gradient_equals_the_local_one(spark):
    rng = np.random.default_rng(4)
    rows = [([[int(x) for x in rng.integers(0, 40, 3)] for _ in range(n)], [int(x) for x in rng.integers(0, 3, n)]) for n in rng.integers(1, 7, 60)]
    df = spark.createDataFrame(rows, "ids array<array<int>>, labels array<int>").repartition(3)
    far, near = CRFTrainer(["a", "b", "c"], iterations=8), CRFTrainer(["a", "b", "c"], iterations=8)
    one, two = far.fit(df), near.fit_sample(df, 60)
    assert np.allclose(one.weights.state, two.weights.state, atol=1e-6) and np.allclose(far.history, near.history)


def test_further_fields_make_features(spark):
    from seqphrase.plans.models import token_items

    rows = spark.createDataFrame([([("電話", "Na"), ("響", "VH")],)], "tokens array<struct<form:string,pos:string>>")
    sense = {"sense": lambda t: F.when(t["form"] == "電話", "device")}
    items = rows.select(token_items(F.col("tokens"), sense).alias("items"))
    wanted = templates.with_extra([], ["sense"], (0,))
    assert items.select(templates.extract(F.col("items"), wanted).alias("x")).first()["x"] == [["device"], ["X"]]
    assert "sense" not in rows.select(token_items(F.col("tokens")).alias("items")).schema["items"].dataType.elementType.names
    assert templates.with_extra(templates.CHUNK, []) == templates.CHUNK


def test_spans_by_character_and_merged_types(spark):
    rows = spark.createDataFrame([("NP:0:2 XDE:2:3 ADVP:3:4", ["ab", "c", "def", "g"])], "s string, forms array<string>")
    shown = rows.select(codecs.show_spans(codecs.merge_xp(evaluate.char_spans(codecs.parse_spans(F.col("s")), F.col("forms")))).alias("x")).first()["x"]
    assert shown == "NP:0:3 XP:3:6 XP:6:7"


def test_tagged_words_and_cost(spark):
    rows = spark.createDataFrame([(["ab", "c", "d"], ["N", "V", "N"], ["ab", "cd"], ["N", "V"])], "g array<string>, gt array<string>, p array<string>, pt array<string>")
    r = evaluate.tagged_words_prf(rows, "g", "gt", "p", "pt", []).first()
    assert (r["tp"], r["gold"], r["pred"]) == (1, 3, 2)
    seen = evaluate.run_metrics(rows, {"sentences": F.count(F.lit(1)), "words": F.sum(F.size("g"))}, "test")
    assert seen["sentences"] == 1 and seen["words"] == 3 and seen["seconds"] > 0


def test_sentence_numbers_do_not_repeat(spark):
    df = spark.createDataFrame([(1, "w " * 3000 + ". next one.")], "doc_id int, text string")
    numbers = [r["sent_no"] for r in surface.split_sentences(df, max_len=2).select("sent_no").collect()]
    assert len(numbers) == len(set(numbers)) > 1500


def test_group_ablation_trains_on_all_of_the_nine_tenths(spark, sf_dir, monkeypatch):
    from seqphrase.crf import model
    from seqphrase.plans import models

    seen = []
    prepared = model.prepared

    def noted(df):
        packed = prepared(df)
        seen.append(sum(int(b.times.sum()) for b, _ in model.unpacked(packed.toArrow().to_batches())))
        return packed

    monkeypatch.setattr(model, "prepared", noted)
    monkeypatch.setattr(models, "_kept", {})
    rows = {r["without"]: r["f"] for r in models.ablation_groups(spark, sf_dir).collect()}
    assert set(seen) == {models.gold_of(spark, sf_dir, "train").count()}
    assert set(rows) == {"all", *templates.CHUNK_GROUPS} and all(f > 0.9 for f in rows.values())


def test_models_of_chosen_templates_equal_those_of_rows_without_the_others(spark):
    rng = np.random.default_rng(5)
    rows = [([[int(x) + 40 * k for k, x in enumerate(rng.integers(0, 40, 3))] for _ in range(n)], [int(x) for x in rng.integers(0, 3, n)]) for n in rng.integers(1, 7, 60)]
    kinds = "ids array<array<int>>, labels array<int>"
    trainer = CRFTrainer(["a", "b", "c"], iterations=6)
    found = trainer.fit_each(spark.createDataFrame(rows, kinds).repartition(3), [[0, 1, 2], [0, 2]])
    for model, columns in zip(found, ([0, 1, 2], [0, 2])):
        want = CRFTrainer(["a", "b", "c"], iterations=6).fit(spark.createDataFrame([([[p[k] for k in columns] for p in ids], gold) for ids, gold in rows], kinds))
        assert (model.weights.ids == want.weights.ids).all() and np.allclose(model.weights.state, want.weights.state, atol=1e-6)


def test_scaled_posteriors_equal_those_by_logarithms():
    from seqphrase.crf import inference

    rng = np.random.default_rng(6)
    for spread in (1, 20):
        e, tr, n, times = rng.normal(size=(30, 9, 5)) * spread, rng.normal(size=(5, 5)) * spread, rng.integers(0, 10, 30), rng.integers(1, 4, 30).astype(float)
        for a, b in zip(inference._scaled_posteriors(e, tr, n, times), inference._log_posteriors(e, tr, n, times)):
            assert np.allclose(a, b)
    assert inference._scaled_posteriors(e * 100, tr * 100, n, times) is None
    one = e[:1].copy()
    inference.posteriors(one, tr, np.array([9]))
    assert (one == e[:1]).all()  # what is given stays as it is
    assert all(np.isfinite(x).all() for x in inference.posteriors(e * 100, tr * 100, n, times))


def test_nbest_ablation_trains_on_all_of_the_nine_tenths(spark, sf_dir, monkeypatch):
    from seqphrase.crf import model
    from seqphrase.plans import models

    seen = []
    prepared = model.prepared

    def noted(df):
        packed = prepared(df)
        seen.append(sum(int(b.times.sum()) for b, _ in model.unpacked(packed.toArrow().to_batches())))
        return packed

    monkeypatch.setattr(model, "prepared", noted)
    monkeypatch.setattr(models, "_kept", {})
    rows = {r["n"]: r["f"] for r in models.ablation_nbest(spark, sf_dir).collect()}
    assert seen == [models.gold_of(spark, sf_dir, "train").count()] * 2
    assert set(rows) == {1, 2, 5, 10} and all(f > 0.9 for f in rows.values())


def test_families_train_on_all_of_the_nine_tenths(spark, sf_dir, monkeypatch):
    from seqphrase.crf import local, model
    from seqphrase.operators import hmm
    from seqphrase.plans import experiments, models

    seen, tokens, prepared, token_rows, fit = [], [], model.prepared, local.token_rows, hmm.HMMTagger.fit

    def noted(df, **how):
        packed = prepared(df, **how)
        seen.append(sum(int(b.times.sum()) for b, _ in model.unpacked(packed.toArrow().to_batches())))
        return packed

    def weighed(*args):
        rows = token_rows(*args)
        tokens.append(rows.agg(F.sum("weight")).first()[0])
        return rows

    monkeypatch.setattr(model, "prepared", noted)
    monkeypatch.setattr(local, "token_rows", weighed)
    monkeypatch.setattr(hmm.HMMTagger, "fit", classmethod(lambda cls, df: (seen.append(df.count()), fit(df))[1]))
    monkeypatch.setattr(models, "_kept", {})
    rows = {r["family"]: r["accuracy"] for r in experiments.families(spark, sf_dir).collect()}
    train = models.gold_of(spark, sf_dir, "train")
    assert seen == [train.count()] * 3 and tokens == [train.agg(F.sum(F.size("words"))).first()[0]] * 2
    assert len(rows) == 6 and all(x > 0.9 for x in rows.values())


def test_perceptron_decodes_ahead_as_one_by_one():
    import pyarrow as pa

    from seqphrase.crf import inference, model

    rng = np.random.default_rng(7)
    y, packs, sents = 3, [], []
    pattern = rng.integers(0, y, 30)
    for _ in range(3):
        ids = [[[int(x) for x in rng.choice(30, 4)] for _ in range(n)] for n in rng.integers(0, 6, 80)]
        gold = [[int(pattern[p[0]]) for p in s] for s in ids]
        column, labels = pa.array(ids, pa.list_(pa.list_(pa.int32()))), pa.array(gold, pa.list_(pa.int32()))
        flat = np.asarray(labels.flatten(), np.int64)
        packs.append(model.Batch(*model.sequences(column), also=flat, apart=True).compact(flat))
        sents += [(np.array(s), g) for s, g in zip(ids, gold) if s]
    w = model.Weights(np.arange(30), rng.integers(-1, 2, (30, y)).astype(float), np.zeros((y, y)))
    state, trans = w.state.copy(), w.transition.copy()
    total = [np.zeros_like(state), np.zeros_like(trans)]
    for feats, gold in sents:
        path = inference.best_paths(state[feats].sum(1)[None], trans, np.array([len(feats)]))[0][0]
        for t, (p, q) in enumerate(zip(path, gold)):
            if p != q:
                state[feats[t], q] += 1
                state[feats[t], p] -= 1
        for labels, d in ((gold, 1), (path, -1)):
            for a, b in zip(labels, labels[1:]):
                trans[a, b] += d
        total[0] += state
        total[1] += trans
    assert np.allclose(model.perceptron_pass(w, packs), np.concatenate([x.ravel() / len(sents) for x in total]))


def test_chain_labels_equal_those_found_one_by_one():
    from seqphrase.crf.local import ChainModel
    from seqphrase.crf.model import Batch, sequences
    import pyarrow as pa

    rng = np.random.default_rng(8)
    k, labels = 4, list("abcd")
    ids = [[[int(x) for x in rng.integers(0, 20, 3)] for _ in range(n)] for n in [0, 1, *rng.integers(0, 20, 60)]]

    def one(model, feats):
        base = model.weights[np.array(feats)].sum(1) + model.bias
        if not model.previous.any():
            return base.argmax(1).tolist()
        logits = base[:, None, :] + model.previous[None]
        norm = logits - np.log(np.exp(logits).sum(2, keepdims=True))
        score, back = norm[0, -1], []
        for t in range(1, len(feats)):
            cand = score[:, None] + norm[t, :-1]
            back.append(cand.argmax(0))
            score = cand.max(0)
        path = [int(score.argmax())]
        for b in reversed(back):
            path.append(int(b[path[-1]]))
        return path[::-1]

    for previous in (rng.normal(size=(k + 1, k)), np.zeros((k + 1, k))):
        model = ChainModel(labels, rng.normal(size=(20, k)), previous, rng.normal(size=k))
        batch = Batch(*sequences(pa.array(ids, pa.list_(pa.list_(pa.int32())))))
        found = np.split(model.best_labels(batch), np.cumsum(batch.lengths)[:-1])
        assert [found[w].tolist() for w in batch.which] == [one(model, s) if s else [] for s in ids]
        assert model.tag(ids[2]) == [labels[i] for i in one(model, ids[2])] if ids[2] else True


def test_weighted_tokens_train_as_tokens(spark):
    from pyspark.ml.classification import LogisticRegression

    from seqphrase.crf import local

    rng = np.random.default_rng(9)
    rows = [([[int(x) for x in rng.choice(6, 2, replace=False)] for _ in range(n)], [int(x) for x in rng.integers(0, 2, n)]) for n in rng.integers(0, 9, 90)]
    tokens = local.token_rows(spark.createDataFrame(rows, "ids array<array<int>>, labels array<int>").repartition(3), 3, 2, True).persist()
    apart = tokens.selectExpr("label", "features", "1.0D as weight", "explode(sequence(1, int(weight))) as i")
    assert tokens.agg(F.sum("weight")).first()[0] == sum(len(g) for _, g in rows) == apart.count() > tokens.count()
    fitted = [LogisticRegression(family="multinomial", maxIter=200, tol=1e-12, regParam=local.penalty(r, 0.1), weightCol="weight").fit(r) for r in (tokens, apart)]
    assert local.penalty(apart, 0.1) == 0.1 and np.allclose(*[m.coefficientMatrix.toArray() for m in fitted], atol=1e-5)
