"""The paper's experiments on the given tables: full-split training, official evaluation, audit and retraining, families, ablations, cost.

Predictions that several measures share are stored once per application and data folder.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from seqphrase.crf import templates
from seqphrase.crf.local import ChainModel
from seqphrase.crf.model import CRFTrainer, PerceptronTrainer
from seqphrase.functions import chars, codecs
from seqphrase.functions.codecs import PHRASE_TYPES, POSITION_TAGS
from seqphrase.operators import align, audit, evaluate, grammar, hmm, lexicon, ngram_lm, surface
from seqphrase.plans import language, models
from seqphrase.plans.grammar import _UNIGRAM_SQL, unigram_predicted
from seqphrase.plans.text import GTOK4_SQL
from seqphrase.registry import query
from seqphrase.sources.tables import scratch, staged, table

ROUNDS = 12
#: Types after adverbial and relative phrases are counted as one.
MERGED_TYPES = ["S", "VP", "NP", "GP", "PP", "XP"]


def stored(spark, sf_dir, name: str, make) -> DataFrame:
    """Rows written once and read by every measure over them."""

    def write():
        path = scratch(spark, name)
        make().write.parquet(path)
        return path

    return spark.read.parquet(models.kept(spark, sf_dir, f"stored {name}", write))


def union(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


# Training on nine tenths, distributed

def _full(spark, sf_dir, name: str, make, labels: list[str]):
    """``make`` gives ids and labels of a source."""
    return models.kept(spark, sf_dir, f"full {name}", lambda: models._fit(make(spark, sf_dir, source=models.gold_of(spark, sf_dir, "train"), keep=["labels"]), labels, CRFTrainer(labels, iterations=ROUNDS)))


@query()
def full_split_segment(spark, sf_dir):
    """Segmenter trained on all of the nine tenths, scored on the tenth."""
    test = models.segment_rows(spark, sf_dir, source=models.gold_of(spark, sf_dir, "test"), keep=["gold"])
    decoded = _full(spark, sf_dir, "segment", models.segment_rows, POSITION_TAGS).decode(test, ["gold"])
    pred = decoded.withColumn("plain", F.array_join("gold", "")).select("gold", models.words_of().alias("pred"))
    return evaluate.segmentation_prf(pred, "gold", "pred", [])


@query()
def full_split_pos(spark, sf_dir):
    """Tagger trained on all of the nine tenths: accuracy on the tenth."""
    test = models.tag_rows(spark, sf_dir, source=models.gold_of(spark, sf_dir, "test"), keep=["split", "gold"])
    return models.accuracy(_full(spark, sf_dir, "tag", models.tag_rows, models.tag_labels(spark, sf_dir)).decode(test, ["split", "gold"]), ["split"])


@query()
def full_split_chunk(spark, sf_dir):
    """Chunker trained on all of the nine tenths: scores by type on the tenth."""
    test = models.chunk_rows(spark, sf_dir, source=models.gold_of(spark, sf_dir, "test"), keep=["base"])
    decoded = _full(spark, sf_dir, "chunk", models.chunk_rows, models.IOB).decode(test, ["base"]).withColumn("pred", codecs.iob_to_spans(F.col("tags")))
    return evaluate.phrase_prf(decoded, "base", "pred", PHRASE_TYPES)


# The official evaluation: words given, everything else predicted, scored against full brackets

def official(spark, sf_dir) -> DataFrame:
    """sent_id, base, full, spans by characters, over the held-out part."""

    def make():
        rows = models.given_words(spark, sf_dir, "test")
        at = lambda spans, forms: evaluate.char_spans(F.col(spans), forms)
        return rows.select("sent_id", "dist", at("base", F.col("given")).alias("base"), at("full", F.col("given")).alias("full"), at("spans", F.col("words.form")).alias("spans"))

    return stored(spark, sf_dir, "official", make)


def merged_types(df: DataFrame, *cols: str) -> DataFrame:
    for c in cols:
        df = df.withColumn(c, codecs.merge_xp(F.col(c)))
    return df


@query()
def official_report(spark, sf_dir):
    """Micro and macro scores against full and base brackets, with adverbial and relative phrases as they are or merged."""
    plain = official(spark, sf_dir)
    cell = lambda name, df: df.select(F.lit(name).alias("measure"), "p", "r", "f")
    parts = []
    for kind, rows in (("", plain), (" merged", merged_types(plain, "base", "full", "spans"))):
        types = PHRASE_TYPES if not kind else MERGED_TYPES
        parts += [
            cell("full micro" + kind, evaluate.bracket_micro(rows, "full", "spans")), cell("full macro by sentence" + kind, evaluate.bracket_macro(rows, "full", "spans")),
            cell("full macro by type" + kind, evaluate.bracket_macro(rows, "full", "spans", by="type", types=types)), cell("base micro" + kind, evaluate.bracket_micro(rows, "base", "spans")),
        ]
    return union(parts)


@query()
def official_recovery(spark, sf_dir):
    """Recovered constituents by type after merging adverbial and relative phrases."""
    return evaluate.phrase_recovery(merged_types(official(spark, sf_dir), "full", "spans"), "full", "spans", MERGED_TYPES)


@query()
def merged_chunk_prf(spark, sf_dir):
    """Chunk scores by type on the held-out part with adverbial and relative phrases merged, in truth and prediction."""
    return evaluate.phrase_prf(merged_types(models.chunked(spark, sf_dir, "test"), "base", "pred"), "base", "pred", MERGED_TYPES)


# Tags

@query(f"WITH {_UNIGRAM_SQL} SELECT split, pos AS tag, count(*) AS tokens, sum((pos = pred)::INT)::BIGINT AS correct, round(avg((pos = pred)::INT), 6) AS recall FROM up GROUP BY ALL")
def pos_recall_by_tag(spark, sf_dir):
    """Recall of each tag by the most frequent tag of a form."""
    return evaluate.recall_by(unigram_predicted(spark, sf_dir), "pos", "pred", ["split"])


@query()
def joint_tag_scores(spark, sf_dir):
    """Words with their tags, right in both, when 1, 2 or 5 segmentations compete by the sum of log-likelihoods."""
    tags = models.gold(spark, sf_dir).where("split = 'test'").select("sent_id", F.col("words.pos").alias("gold_pos"))
    parts = []
    for n in (1, 2, 5):
        chosen = align.joint_best(models.candidates(spark, sf_dir, n, "test"), "candidates", ["sent_id", "gold"]).join(tags, "sent_id")
        scored = evaluate.tagged_words_prf(chosen.select("gold", "gold_pos", F.col("best.words").alias("pred"), F.col("best.tags").alias("tags")), "gold", "gold_pos", "pred", "tags", [])
        parts.append(scored.select(F.lit(n).alias("n"), "tp", "gold", "pred", "p", "r", "f"))
    return union(parts)


# Audit, repair, retraining

@query()
def audit_retrain(spark, sf_dir):
    """Segmenters trained on the raw and on the repaired layer of the same sentences, both scored on the clean tenth."""
    rows = grammar.layers(grammar.grammar_corpus(spark, sf_dir))
    marked = rows.select("sent_id", "split", "text", F.col("raw.form").alias("raw_words"), audit.without_tags("raw").alias("plain"))
    decisions = audit.majority_decisions(audit.split_merge_conflicts(marked.select(F.col("plain").alias("words")), []), audit.CLEAR)
    fixed = audit.repair(marked, decisions, words="raw_words")
    as_layer = lambda c: F.transform(c, lambda w: F.struct(w.alias("form")))
    known, test = models._system(spark, sf_dir), models.segment_rows(spark, sf_dir, source=models.gold_of(spark, sf_dir, "test"), keep=["gold"])
    parts = []
    for name, col in (("raw", "raw_words"), ("repaired", "repaired")):
        # Sentences that the audit changed come first; both layers train on the same ones.
        rows = fixed.where("split = 'train'").withColumn("layer", as_layer(F.col(col)))
        chosen = rows.orderBy(F.desc("changed"), F.xxhash64("sent_id"), "sent_id").limit(models.SAMPLE)
        model = models._fit(models.segment_rows(spark, sf_dir, source=chosen, words=known, layer="layer"), POSITION_TAGS)
        pred = model.decode(test, ["gold"]).withColumn("plain", F.array_join("gold", "")).select("gold", models.words_of().alias("pred"))
        parts.append(evaluate.segmentation_prf(pred, "gold", "pred", []).select(F.lit(name).alias("trained_on"), "p", "r", "f"))
    return union(parts)


# Language models over two segmentations

def lm_training(spark, sf_dir) -> DataFrame:
    """Training documents that are not labelled bad and hold no benchmark passage."""
    labels = table(spark, sf_dir, "labels").where("quality = 0").select("doc_id")
    leaked = language.leakage_guard(spark, sf_dir).select("doc_id")
    return language.training_words(spark, sf_dir).join(labels, "doc_id", "left_anti").join(leaked, "doc_id", "left_anti")


def _wer(spark, sf_dir, words: DataFrame) -> DataFrame:
    """stage, edits, words, wer of the corrupted turns before and after rescoring with a trigram model of ``words``."""
    known = ngram_lm.words_by_code(ngram_lm.vocab(words.select(F.explode("words").alias("word")), language.VOCABULARY))
    lm = ngram_lm.TrigramModel(ngram_lm.trigram_rows(ngram_lm.coded(words, known, []), []))
    key = ["conv_id", "turn", "role", "rank"]
    said = ngram_lm.coded(language.hypotheses(spark, sf_dir), known, key)
    means = lm.score(ngram_lm.trigram_rows(said, key)).groupBy(*key).agg(F.round(F.avg("logp"), 6).alias("mean"))
    chosen = staged(means.groupBy(*key[:3]).agg(F.min_by("rank", F.struct((-F.col("mean")).alias("a"), "rank")).alias("chosen")), "chosen")
    bad = language.hypotheses(spark, sf_dir).where("rank = 1").select(*key[:3], F.col("words").alias("hyp"))
    both = language.turns(spark, sf_dir).join(bad, key[:3]).join(chosen, key[:3])
    picked = F.when(F.col("chosen") == 1, F.col("hyp")).otherwise(F.col("words"))
    rows = both.select("words", F.inline(F.array(F.struct(F.lit("first").alias("stage"), F.col("hyp").alias("hyp")), F.struct(F.lit("rescored").alias("stage"), picked.alias("hyp")))))
    return evaluate.word_error_rate(evaluate.word_errors(rows, "words", "hyp", ["stage"]), ["stage"])


@query()
def lm_relative_reduction(spark, sf_dir):
    """Word errors after rescoring with models of the raw and of the audited segmentation, and the share of errors that went."""
    raw = staged(lm_training(spark, sf_dir).select("doc_id", "lang", "words"), "raw")
    decisions = audit.majority_decisions(audit.split_merge_conflicts(raw, ["lang"]).groupBy("w1", "w2").agg(F.sum("split_cnt").alias("split_cnt"), F.sum("merged_cnt").alias("merged_cnt")))
    audited = staged(audit.repair(raw, decisions, key="doc_id").select("doc_id", "lang", F.col("repaired").alias("words")), "audited")
    parts = []
    for name, words in (("raw", raw), ("audited", audited)):
        found = _wer(spark, sf_dir, words).groupBy().pivot("stage", ["first", "rescored"]).agg(F.first("wer"))
        parts.append(found.select(F.lit(name).alias("model"), F.col("first").alias("wer_before"), F.col("rescored").alias("wer_after"), evaluate.ratio(F.col("first") - F.col("rescored"), F.col("first")).alias("reduction")))
    return union(parts)


# Families and ablations, on equal rows

@query()
def families(spark, sf_dir):
    """Tag accuracy on the held-out part of six families, all trained on all of the nine tenths."""
    labels, source, test = models.tag_labels(spark, sf_dir), models.gold_of(spark, sf_dir, "train"), models.gold_of(spark, sf_dir, "test")
    train_ids, test_ids = models.tag_rows(spark, sf_dir, source=source, keep=["labels"]), models.tag_rows(spark, sf_dir, source=test, keep=["gold"])
    low = lambda s: models._low_bits(spark, sf_dir, s)
    cell = lambda name, decoded: models.accuracy(decoded, []).select(F.lit(name).alias("family"), "correct", "tokens", "accuracy")
    parts = [cell("crf", models.whole_tag_model(spark, sf_dir).decode(test_ids, ["gold"])), cell("perceptron", models._fit(train_ids, labels, PerceptronTrainer(labels)).decode(test_ids, ["gold"]))]
    for name, fit in (("maximum entropy chain", ChainModel.fit_memm), ("support vectors", ChainModel.fit_svm)):
        parts.append(cell(name, fit(low(source), labels).decode(low(test), ["gold"])))
    flat = lambda df: df.select("sent_id", F.col("words.form").alias("obs"), F.col("words.pos").alias("tags"))
    held = flat(test).withColumnRenamed("tags", "gold")
    markov = hmm.HMMTagger.fit(flat(source)).decode(held.select(F.struct("sent_id", "gold").alias("key"), "obs"), id_col="key")
    parts.append(cell("hidden markov", markov.select("key.gold", "tags")))
    tokens = lambda df: df.select(F.explode_outer("words").alias("t")).select("t.form", "t.pos")
    once = hmm.unigram_tagger(tokens(test), tokens(source)).agg(F.sum((F.col("pos") == F.col("pred")).cast("bigint")).alias("correct"), F.count(F.lit(1)).alias("tokens"))
    parts.append(once.select(F.lit("most frequent tag").alias("family"), "correct", "tokens", F.round(F.col("correct") / F.col("tokens"), 6).alias("accuracy")))
    return union(parts)


#: Sources of the segmenter's features and their fields.
SOURCES = {"none": set(), "radicals": {"b", "sb"}, "lexicon": {"wl", "wt"}, "digits and marks": {"d", "pm"}, "radicals and lexicon": {"b", "sb", "wl", "wt"}}


@query()
def ablation_sources(spark, sf_dir):
    """Segmentation scores on the held-out part with a source of features left out."""
    source, test, parts = models.sample_of(spark, sf_dir, models.SMALL_SAMPLE), models.gold(spark, sf_dir).where("split = 'test'"), []
    for name, fields in SOURCES.items():
        wanted = templates.without_fields(templates.SEGMENT, fields)
        model = models._fit(models.segment_rows(spark, sf_dir, wanted, source=source), POSITION_TAGS, CRFTrainer(POSITION_TAGS, iterations=ROUNDS))
        pred = model.decode(models.segment_rows(spark, sf_dir, wanted, source=test), ["gold"]).withColumn("plain", F.array_join("gold", "")).select("gold", models.words_of().alias("pred"))
        parts.append(evaluate.segmentation_prf(pred, "gold", "pred", []).select(F.lit(name).alias("without"), "p", "r", "f"))
    return union(parts)


@query()
def ablation_lexicon_model(spark, sf_dir):
    """The trained segmenter with a tenth, half and all of the lexicon."""
    full = lexicon.system_lexicon(grammar.grammar_corpus(spark, sf_dir))
    order = [r["word"] for r in full.orderBy(F.desc("cnt"), "word").select("word").limit(lexicon.BROADCAST_ENTRIES).collect()]
    known, parts = models._system(spark, sf_dir), []
    source, test = models.sample_of(spark, sf_dir, models.SMALL_SAMPLE), models.gold(spark, sf_dir).where("split = 'test'")
    for share in (10, 50, 100):
        words = {w: known[w] for w in order[: max(1, len(order) * share // 100)]}
        model = models._fit(models.segment_rows(spark, sf_dir, source=source, words=words), POSITION_TAGS, CRFTrainer(POSITION_TAGS, iterations=ROUNDS))
        pred = model.decode(models.segment_rows(spark, sf_dir, source=test, words=words), ["gold"]).withColumn("plain", F.array_join("gold", "")).select("gold", models.words_of().alias("pred"))
        parts.append(evaluate.segmentation_prf(pred, "gold", "pred", []).select(F.lit(share).alias("percent"), F.lit(len(words)).alias("words"), "p", "r", "f"))
    return union(parts)


#: An example of a further field: the kind of thing that a word's last character says it is.
SENSE = {"sense": lambda t: F.concat(codecs.coarse_pos(t["pos"]), F.lit(":"), F.right(t["form"], F.lit(1)))}
_SENSE_SQL = f"""WITH {GTOK4_SQL} SELECT coalesce(lag(sense) OVER w, '<s>') || '|' || sense AS value, 0 AS n FROM (SELECT sent_id, i, pos || ':' || right(form, 1) AS sense FROM g4) WINDOW w AS (PARTITION BY sent_id ORDER BY i)"""


@query(f"SELECT value, count(*) AS cnt FROM ({_SENSE_SQL}) GROUP BY value")
def extra_field_counts(spark, sf_dir):
    """Features of a field given through the hook: pairs of neighbours, counted."""
    field = {"sense": lambda t: F.concat(t["pos"], F.lit(":"), F.right(t["form"], F.lit(1)))}
    items = models.chunk_items(spark, sf_dir, extra_fields=field)
    return templates.feature_counts(items, "items", [templates.run_of("sense", -1, 0)]).select("value", "cnt")


@query()
def chunk_with_senses(spark, sf_dir):
    """The chunker with and without a further field."""
    source, test, parts = models.sample_of(spark, sf_dir, models.SMALL_SAMPLE), models.gold(spark, sf_dir).where("split = 'test'"), []
    for name, field in (("none", {}), ("sense", SENSE)):
        wanted = templates.with_extra(templates.CHUNK, list(field))
        rows = lambda s: models.chunk_rows(spark, sf_dir, wanted, source=s, extra_fields=field)  # noqa: B023, E731
        model = models._fit(rows(source), models.IOB, CRFTrainer(models.IOB, iterations=ROUNDS))
        pred = model.decode(rows(test), ["base"]).withColumn("pred", codecs.iob_to_spans(F.col("tags")))
        parts.append(evaluate.bracket_micro(pred, "base", "pred").select(F.lit(name).alias("extra"), "p", "r", "f"))
    return union(parts)


# Cost

@query()
def cost_record(spark, sf_dir):
    """Sentences, characters and tokens a second of each stage over the whole corpus, with features and steps of its model."""
    out = []
    counts = lambda text, n: {"sentences": F.count(F.lit(1)), "characters": F.sum(text), "tokens": F.sum(n)}
    gold = models.gold(spark, sf_dir)
    for name, model, decoded in (
        ("segment", models.segment_model(spark, sf_dir), lambda m: m.decode(models.segment_rows(spark, sf_dir, keep=["gold"]), ["gold"])),
        ("tag", models.tag_model(spark, sf_dir), lambda m: m.decode(models.tag_rows(spark, sf_dir, keep=["gold"]), ["gold"])),
        ("chunk", models.chunk_model(spark, sf_dir), lambda m: m.decode(models.chunk_rows(spark, sf_dir, source=gold.withColumn("gold", F.col("tokens.form")), keep=["gold"]), ["gold"])),
    ):
        rows = decoded(model)
        seen = evaluate.run_metrics(rows, counts(F.length(F.array_join("gold", "")), F.size("tags")), name)
        out.append((name, seen["seconds"], seen["sentences"], seen["characters"], seen["tokens"], seen["sentences_per_second"], seen["characters_per_second"], len(model.weights.ids)))
    changed = gold.select(F.avg(F.col("text").rlike(chars.unstable()).cast("int"))).first()[0]
    kind = "stage string, seconds double, sentences bigint, characters bigint, tokens bigint, sentences_per_second double, characters_per_second double, features bigint"
    return spark.createDataFrame(out, kind).withColumn("normalised_in_python", F.lit(float(changed or 0)))


@query()
def open_text(spark, sf_dir):
    """Documents by source through sentences, tagger, compounds and chunker: coverage and phrases (there is no truth)."""
    docs = table(spark, sf_dir, "documents").select("source", "text")
    pieces = surface.split_sentences(docs).select("source", "sent_no", F.col("words").alias("forms"))
    return models.covered_by(models.coverage(pieces, "source", spark, sf_dir), "source")
