"""Trained models on the grammar corpus: segmentation, tagging, chunking, the whole pipeline and its experiments.

Models train on a bounded sample of the training part (SAMPLE sentences, picked by a hash of the
id) and decode everything; those of ``ablation_groups``, ``ablation_nbest`` and ``families`` train on the whole training part.
They are kept per application and data folder.
"""

from __future__ import annotations

import pickle

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from seqphrase.crf import features, templates
from seqphrase.crf.local import ChainModel
from seqphrase.crf.model import Batch, CRFTrainer, PerceptronTrainer, listed
from seqphrase.functions import chars, codecs
from seqphrase.functions.codecs import PHRASE_TYPES, POSITION_TAGS
from seqphrase.operators import align, chunk, compound, evaluate, grammar, lexicon, surface
from seqphrase.plans.text import GTOK4_SQL
from seqphrase.registry import query
from seqphrase.sources.tables import spread, stream_table, table

SAMPLE, SMALL_SAMPLE, ITERATIONS, BITS, N_BEST = 1500, 500, 20, 18, 5
IOB = ["O"] + [f"{m}-{t}" for t in PHRASE_TYPES for m in "BI"]
#: First of the tags is the most common open class.
OPEN_TAGS = ["Na", "Nb", "Nc", "VC", "VH"]
_kept: dict = {}


def kept(spark, sf_dir, name, make):
    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key not in _kept:
        _kept[key] = make()
    return _kept[key]


def dealt(spark, sf_dir) -> DataFrame:
    """The corpus, dealt over all tasks by order line before it is verbalised."""
    return grammar.grammar_corpus(spark, sf_dir, pick=lambda lines: spread(lines, "l_orderkey", "l_linenumber"))


def gold(spark, sf_dir) -> DataFrame:
    """All sentences of ``dealt`` with their layers."""
    return grammar.layers(dealt(spark, sf_dir))


def gold_of(spark, sf_dir, split: str) -> DataFrame:
    return gold(spark, sf_dir).where(F.col("split") == split)


def sampled(df: DataFrame, n: int) -> DataFrame:
    return df.where("split = 'train'").orderBy(F.xxhash64("sent_id"), "sent_id").limit(n)


def sample_of(spark, sf_dir, n: int) -> DataFrame:
    """Gold rows of ``n`` training sentences, picked before they are verbalised."""
    return grammar.layers(grammar.grammar_corpus(spark, sf_dir, pick=lambda lines: sampled(lines, n)))


def _system(spark, sf_dir):
    """word -> possible tags, of a size that can be sent (checked)."""

    def make():
        lex = lexicon.system_lexicon(dealt(spark, sf_dir)).select("word", F.array_join("pos", "_").alias("pos"))
        rows = lex.limit(lexicon.BROADCAST_ENTRIES + 1).collect()
        if len(rows) > lexicon.BROADCAST_ENTRIES:
            raise ValueError("the lexicon is too large to send")
        return {r["word"]: r["pos"] for r in rows}

    return kept(spark, sf_dir, "lexicon", make)


def flag(col):
    return F.when(col, "1").otherwise("0")


def char_items(df: DataFrame, words: dict[str, str], text: str, keep: list[str]) -> DataFrame:
    """Adds ``items``: per character c, b, sb, wl, wt, d, pm. The cover comes from an Arrow pass, the rest is native."""
    entries, longest = frozenset(words), max(map(len, words), default=0)

    def run(batches):
        for b in batches:
            at = {n: i for i, n in enumerate(b.schema.names)}
            found = [lexicon.cover(t or "", entries, longest) for t in b.column(at[text]).to_pylist()]
            wl = pa.array([[str(n) for n, _ in f] for f in found], pa.list_(pa.string()))
            wt = pa.array([[lexicon.position_tag(n, i - s) if n else "X" for i, (n, s) in enumerate(f)] for f in found], pa.list_(pa.string()))
            rads = [chars.radicals(t or "") for t in b.column(at[text]).to_pylist()]
            rad = pa.array([[str(r) for r in x] for x in rads], pa.list_(pa.string()))
            same = pa.array([["1" if i and r and r == x[i - 1] else "0" for i, r in enumerate(x)] for x in rads], pa.list_(pa.string()))
            yield pa.RecordBatch.from_arrays([*[b.column(at[k]) for k in keep], b.column(at[text]), wl, wt, rad, same], names=[*keep, "__text", "__wl", "__wt", "__r", "__s"])

    kinds = "".join(f"`{k}` {df.schema[k].dataType.simpleString()}, " for k in keep)
    covered = df.select(*keep, F.col(text)).mapInArrow(run, kinds + "__text string, __wl array<string>, __wt array<string>, __r array<string>, __s array<string>")
    zipped = F.arrays_zip(chars.characters(F.col("__text")).alias("c"), F.col("__r").alias("r"), F.col("__s").alias("s"), F.col("__wl").alias("wl"), F.col("__wt").alias("wt"))
    item = lambda x: F.struct(x["c"].alias("c"), x["r"].alias("b"), x["s"].alias("sb"), x["wl"].alias("wl"), x["wt"].alias("wt"), flag(chars.is_digit(x["c"], numerals=True)).alias("d"), flag(chars.is_punct(x["c"])).alias("pm"))
    return covered.select(*keep, F.transform(zipped, item).alias("items"))


def word_items(df: DataFrame, words: dict[str, str], forms: str, keep: list[str]) -> DataFrame:
    """Adds ``items``: per word lpos, pm, wl, fc, lc."""

    def run(batches):
        for b in batches:
            at = {n: i for i, n in enumerate(b.schema.names)}
            lpos = [[words.get(w, "X") for w in s or []] for s in b.column(at[forms]).to_pylist()]
            yield pa.RecordBatch.from_arrays([*[b.column(at[k]) for k in keep], b.column(at[forms]), pa.array(lpos, pa.list_(pa.string()))], names=[*keep, "__w", "__lpos"])

    kinds = "".join(f"`{k}` {df.schema[k].dataType.simpleString()}, " for k in keep)
    looked = df.select(*dict.fromkeys([*keep, forms])).mapInArrow(run, kinds + "__w array<string>, __lpos array<string>") if forms not in keep else df.select(*keep, F.col(forms).alias("__f")).mapInArrow(_renamed(words, keep), kinds + "__w array<string>, __lpos array<string>")
    item = lambda w, l: F.struct(l.alias("lpos"), F.when(w.rlike(r"^\p{P}"), F.left(w, F.lit(1))).otherwise("X").alias("pm"), F.length(w).cast("string").alias("wl"), F.when(l == "X", F.left(w, F.lit(1))).otherwise("X").alias("fc"), F.when(l == "X", F.right(w, F.lit(1))).otherwise("X").alias("lc"))  # noqa: E731, E741
    return looked.select(*keep, F.zip_with("__w", "__lpos", item).alias("items"))


def _renamed(words: dict[str, str], keep: list[str]):
    def run(batches):
        for b in batches:
            forms = b.column(len(keep))
            lpos = [[words.get(w, "X") for w in s or []] for s in forms.to_pylist()]
            yield pa.RecordBatch.from_arrays([*b.columns[: len(keep)], forms, pa.array(lpos, pa.list_(pa.string()))], names=[*keep, "__w", "__lpos"])

    return run


def token_items(tokens, extra_fields: dict | None = None) -> F.Column:
    """Chunking fields of an array of (form, pos): pos, sp, lw, fc, ec, sw1, sw2.

    ``extra_fields`` adds more, name -> function of a token that gives a string column: the place for
    lexical senses, of which there are none by default. Their templates come from ``templates.with_extra``.
    """
    extra_fields = extra_fields or {}
    form = lambda i: F.when(i >= 0, F.get(tokens, i)["form"]).otherwise("")

    def item(i):
        t = F.get(tokens, i)
        return F.struct(t["pos"].alias("pos"), codecs.coarse_pos(t["pos"]).alias("sp"), F.length(t["form"]).cast("string").alias("lw"), F.left(t["form"], F.lit(1)).alias("fc"), F.right(t["form"], F.lit(1)).alias("ec"), flag(t["form"] == form(i - 1)).alias("sw1"), flag(t["form"] == form(i - 2)).alias("sw2"), *[F.coalesce(make(t), F.lit("X")).alias(name) for name, make in extra_fields.items()])

    return F.transform(F.sequence(F.lit(0), F.size(tokens) - 1), item)


def segment_items(spark, sf_dir, source: DataFrame | None = None, words: dict[str, str] | None = None, layer: str = "words") -> DataFrame:
    """Items of the sentences of ``source`` (all, if none is given); ``layer`` holds the words that count as gold."""
    rows = (gold(spark, sf_dir) if source is None else source).select("sent_id", "split", F.col(f"{layer}.form").alias("gold"), chars.fold_variants(F.col("text")).alias("plain"))
    return char_items(rows, _system(spark, sf_dir) if words is None else words, "plain", ["sent_id", "split", "gold"])


def tag_items(spark, sf_dir, source: DataFrame | None = None) -> DataFrame:
    rows = (gold(spark, sf_dir) if source is None else source).select("sent_id", "split", F.col("words.form").alias("forms"), F.col("words.pos").alias("gold"))
    return word_items(rows, _system(spark, sf_dir), "forms", ["sent_id", "split", "gold"])


def chunk_items(spark, sf_dir, source: DataFrame | None = None, extra_fields: dict | None = None) -> DataFrame:
    return (gold(spark, sf_dir) if source is None else source).select("sent_id", "split", "frame", "base", "full", "tokens", token_items(F.col("tokens"), extra_fields).alias("items"))


def numbered(tags, labels: list[str]):
    known = F.array(*map(F.lit, labels))
    return F.transform(tags, lambda t: (F.array_position(known, t) - 1).cast("int"))


def tag_labels(spark, sf_dir) -> list[str]:
    rows = grammar.exploded(dealt(spark, sf_dir).where("split = 'train'")).select(F.col("pos").alias("t")).distinct()
    return kept(spark, sf_dir, "tags", lambda: sorted(r["t"] for r in rows.collect()))  # the tag set


def with_ids(items: DataFrame, parts) -> DataFrame:
    return items.withColumn("ids", templates.feature_ids(F.col("items"), parts, BITS)).drop("items")


def _fit(rows: DataFrame, labels: list[str], trainer=None):
    return (trainer or CRFTrainer(labels, iterations=ITERATIONS)).fit(rows)


def _fit_sample(rows: DataFrame, labels: list[str]):
    """From SAMPLE sentences at most, on the driver: the same steps, without a job for each."""
    return CRFTrainer(labels, iterations=ITERATIONS).fit_sample(rows, SAMPLE)


def char_ids(df: DataFrame, words: dict[str, str], text: str, keep: list[str], parts=templates.SEGMENT) -> DataFrame:
    """``keep`` and ``ids`` of texts: the ids of ``with_ids(char_items(...))`` in one Arrow pass."""
    entries, longest = frozenset(words), max(map(len, words), default=0)
    return features.with_ids(df, keep, text, lambda c: features.char_items(c, entries, longest), features.CHAR_FIELDS, parts, BITS)


def word_ids(df: DataFrame, words: dict[str, str], forms: str, keep: list[str], parts=templates.TAG, bits: int = BITS) -> DataFrame:
    return features.with_ids(df, keep, forms, lambda c: features.word_items(c, words), features.WORD_FIELDS, parts, bits)


def token_ids(df: DataFrame, tokens: str, keep: list[str], parts=templates.CHUNK) -> DataFrame:
    return features.with_ids(df, keep, tokens, features.token_items, features.TOKEN_FIELDS, parts, BITS)


# What goes through the Arrow pass is named by ``keep``: columns that are not asked for are not made.


def segment_rows(spark, sf_dir, parts=templates.SEGMENT, source: DataFrame | None = None, words: dict[str, str] | None = None, layer: str = "words", keep=("sent_id", "split", "gold", "labels")):
    """``keep`` and ``ids`` of the sentences of ``source`` (all, if none is given); ``layer`` holds the words that count as gold."""
    rows = (gold(spark, sf_dir) if source is None else source).select("sent_id", "split", F.col(f"{layer}.form").alias("gold"), chars.fold_variants(F.col("text")).alias("plain"))
    rows = rows.withColumn("labels", numbered(codecs.encode_tags(F.col("gold")), POSITION_TAGS))
    return char_ids(rows, _system(spark, sf_dir) if words is None else words, "plain", list(keep), parts)


def tag_rows(spark, sf_dir, parts=templates.TAG, source: DataFrame | None = None, keep=("sent_id", "split", "gold", "labels"), bits: int = BITS):
    rows = (gold(spark, sf_dir) if source is None else source).select("sent_id", "split", F.col("words.form").alias("forms"), F.col("words.pos").alias("gold"))
    rows = rows.withColumn("labels", numbered(F.col("gold"), tag_labels(spark, sf_dir)))
    return word_ids(rows, _system(spark, sf_dir), "forms", list(keep), parts, bits)


def chunk_rows(spark, sf_dir, parts=templates.CHUNK, source: DataFrame | None = None, extra_fields: dict | None = None, keep=("sent_id", "split", "frame", "base", "full", "tokens", "labels")):
    labels = numbered(codecs.spans_to_iob(F.col("base"), F.size("tokens")), IOB)
    if extra_fields:  # fields given as columns are made natively
        return with_ids(chunk_items(spark, sf_dir, source, extra_fields), parts).withColumn("labels", labels).select(*keep, "ids")
    return token_ids((gold(spark, sf_dir) if source is None else source).withColumn("labels", labels), "tokens", list(keep), parts)


def segment_model(spark, sf_dir):
    return kept(spark, sf_dir, "segment", lambda: _fit_sample(segment_rows(spark, sf_dir, source=sample_of(spark, sf_dir, SAMPLE)), POSITION_TAGS))


def tag_model(spark, sf_dir):
    labels = tag_labels(spark, sf_dir)
    return kept(spark, sf_dir, "tag", lambda: _fit_sample(tag_rows(spark, sf_dir, source=sample_of(spark, sf_dir, SAMPLE)), labels))


def chunk_model(spark, sf_dir):
    return kept(spark, sf_dir, "chunk", lambda: _fit_sample(chunk_rows(spark, sf_dir, source=sample_of(spark, sf_dir, SAMPLE)), IOB))


def whole_segment_model(spark, sf_dir):
    """Trained on all of the nine tenths."""
    return kept(spark, sf_dir, "whole segment", lambda: _fit(segment_rows(spark, sf_dir, source=gold_of(spark, sf_dir, "train"), keep=["labels"]), POSITION_TAGS))


def whole_tag_model(spark, sf_dir):
    """Trained on all of the nine tenths."""
    labels = tag_labels(spark, sf_dir)
    return kept(spark, sf_dir, "whole tag", lambda: _fit(tag_rows(spark, sf_dir, source=gold_of(spark, sf_dir, "train"), keep=["labels"]), labels))


def words_of(tags="tags", plain="plain"):
    return codecs.decode_tags(chars.characters(F.col(plain)), F.col(tags))


def segmented(spark, sf_dir):
    """sent_id, split, gold, pred by the trained segmenter."""
    decoded = segment_model(spark, sf_dir).decode(segment_rows(spark, sf_dir, keep=["sent_id", "split", "gold"]), ["sent_id", "split", "gold"])
    return decoded.withColumn("plain", F.array_join("gold", "")).select("sent_id", "split", "gold", words_of().alias("pred"))


@query()
def crf_segment(spark, sf_dir):
    return segmented(spark, sf_dir).select("sent_id", F.array_join("pred", " ").alias("words"))


@query()
def crf_segment_prf(spark, sf_dir):
    """Segmentation scores on the held-out tenth, with the gap of precision and recall."""
    return evaluate.segmentation_prf(segmented(spark, sf_dir), "gold", "pred", ["split"])


@query()
def crf_pos(spark, sf_dir):
    return tag_model(spark, sf_dir).decode(tag_rows(spark, sf_dir, keep=["sent_id"]), ["sent_id"]).select("sent_id", F.array_join("tags", " ").alias("tags"), "score")


def accuracy(decoded: DataFrame, by: list[str]) -> DataFrame:
    hits = F.size(F.filter(F.zip_with("gold", "tags", lambda a, b: a == b), lambda x: x))
    total = decoded.groupBy(*by).agg(F.sum(hits).alias("correct"), F.sum(F.size("gold")).alias("tokens"))
    return total.withColumn("accuracy", F.round(F.col("correct") / F.col("tokens"), 6))


@query()
def crf_pos_accuracy(spark, sf_dir):
    return accuracy(tag_model(spark, sf_dir).decode(tag_rows(spark, sf_dir), ["sent_id", "split", "gold"]), ["split"])


@query()
def crf_pos_masked(spark, sf_dir):
    """Tags limited to those the lexicon allows; unknown words take any."""
    labels = tag_labels(spark, sf_dir)
    rows = tag_items(spark, sf_dir).withColumn("allowed", F.transform("items", lambda x: F.when(x["lpos"] == "X", F.array().cast("array<int>")).otherwise(numbered(F.filter(F.split(x["lpos"], "_"), lambda t: F.array_contains(F.array(*map(F.lit, labels)), t)), labels))))
    decoded = tag_model(spark, sf_dir).decode(with_ids(rows, templates.TAG), ["sent_id", "split", "gold"], allowed="allowed")
    return decoded.select("sent_id", F.array_join("tags", " ").alias("tags"))


def chunked(spark, sf_dir, split: str | None = None, keep=("sent_id", "split", "frame", "base", "full")):
    source = gold_of(spark, sf_dir, split) if split else None
    decoded = chunk_model(spark, sf_dir).decode(chunk_rows(spark, sf_dir, source=source, keep=keep), list(keep))
    return decoded.withColumn("pred", codecs.iob_to_spans(F.col("tags")))


@query()
def crf_chunk(spark, sf_dir):
    return chunked(spark, sf_dir, keep=["sent_id"]).select("sent_id", codecs.show_spans(F.col("pred")).alias("spans"))


@query()
def crf_chunk_prf(spark, sf_dir):
    """Phrase scores by type on the held-out tenth."""
    return evaluate.phrase_prf(chunked(spark, sf_dir, "test"), "base", "pred", PHRASE_TYPES)


@query()
def crf_bracket_report(spark, sf_dir):
    """Base phrases against full brackets, micro and macro, and against base brackets: what flat chunks can and can't recover."""
    rows = chunked(spark, sf_dir, "test", keep=["base", "full"])
    cell = lambda name, df: df.select(F.lit(name).alias("measure"), "p", "r", "f")
    return cell("full micro", evaluate.bracket_micro(rows, "full", "pred")).unionByName(cell("full macro", evaluate.bracket_macro(rows, "full", "pred"))).unionByName(cell("base micro", evaluate.bracket_micro(rows, "base", "pred")))


@query()
def crf_nbest(spark, sf_dir):
    found = segment_model(spark, sf_dir).nbest(segment_rows(spark, sf_dir, keep=["sent_id"]), ["sent_id"], N_BEST)
    return found.select("sent_id", F.inline_outer("nbest")).select("sent_id", "rank", "score", "loglik")


@query()
def crf_loglik(spark, sf_dir):
    return chunk_model(spark, sf_dir).loglik(chunk_rows(spark, sf_dir, keep=["sent_id", "labels"]), ["sent_id"]).select("sent_id", "logz", "loglik")


@query()
def crf_marginals(spark, sf_dir):
    """Per sentence the least certain position: smallest of the largest posteriors."""
    found = chunk_model(spark, sf_dir).marginals(chunk_rows(spark, sf_dir, keep=["sent_id"]), ["sent_id"])
    return found.select("sent_id", F.array_min(F.transform("marginals", lambda m: F.array_max(m))).alias("least"))


OPENS, CLOSES = (np.array([t in tags for t in POSITION_TAGS]) for tags in (("B1", "B", "S"), ("E", "S")))


def words_cut(text: str, tags: list[str]) -> list[str]:
    """``words_of`` of one text."""
    return words_cut_arrays(pa.array([text], pa.string()), pa.array([tags], pa.list_(pa.string())))[0].as_py()


def words_cut_arrays(texts: pa.StringArray, tags: pa.ListArray) -> pa.ListArray:
    """``words_of`` for passes that are in Arrow anyway: texts with a tag for each character, cut without a loop."""
    texts = pa.concat_arrays([texts.cast(pa.string()).fill_null(""), pa.array([""])])  # one buffer from its beginning
    bounds, raw = (np.frombuffer(x, k) if x is not None and x.size else np.zeros(1, k) for x, k in zip(texts.buffers()[1:], (np.int32, np.uint8)))
    values, offsets = features.flat(tags)
    code = pc.index_in(values, value_set=pa.array(POSITION_TAGS)).to_numpy(zero_copy_only=False)
    start = np.flatnonzero((raw[: bounds[len(texts)]] & 0xC0) != 0x80)  # of characters, in bytes
    if len(start) != len(code):
        raise ValueError("a text and its tags differ in length")
    first = np.zeros(len(code), bool)
    first[offsets[:-1][np.diff(offsets) > 0]] = True
    first |= OPENS[code]
    first[1:] |= CLOSES[code[:-1]]
    cuts = np.append(start[first], bounds[len(texts)]).astype(np.int32)
    words = pa.StringArray.from_buffers(len(cuts) - 1, pa.py_buffer(cuts), texts.buffers()[2])
    return pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(first)])[offsets].astype(np.int32)), words)


CANDIDATE = pa.struct([("rank", pa.int32()), ("words", pa.list_(pa.string())), ("tags", pa.list_(pa.string())), ("total", pa.float64())])
CANDIDATE_SQL = "struct<rank:int,words:array<string>,tags:array<string>,total:double>"


def _candidates(spark, sf_dir, n: int, split: str | None, keep: list[str], schema: str, use, trained: tuple | None = None) -> DataFrame:
    """``keep`` and what ``use(candidates of all rows, offsets)`` makes of them: segmented, cut and tagged in one pass, by the ``trained`` segmenter and tagger or those of the sample."""
    source = gold_of(spark, sf_dir, split) if split else None
    segmenter, tagger = trained or (segment_model(spark, sf_dir), tag_model(spark, sf_dir))
    known = _system(spark, sf_dir)

    def run(model, batch, _, at):
        given, offsets = features.flat(model.best_n(batch, n))
        row = pa.array(np.repeat(np.arange(len(offsets) - 1), np.diff(offsets)))
        forms = words_cut_arrays(at["__source"].take(row), pc.struct_field(given, "tags"))
        windows, which, bounds = features.windows_of(features.word_items(forms, known), features.WORD_FIELDS, templates.TAG, BITS)
        best = tagger.best_n(Batch(windows, bounds, at=which), 1).flatten()
        total = pc.add(pc.struct_field(given, "loglik"), pc.struct_field(best, "loglik"))
        return [use(pa.StructArray.from_arrays([pc.struct_field(given, "rank"), forms, pc.struct_field(best, "tags"), total], fields=list(CANDIDATE)), offsets)]

    return segmenter.map_rows(segment_rows(spark, sf_dir, source=source, keep=keep), keep, schema, run)


def candidates(spark, sf_dir, n: int, split: str | None = None) -> DataFrame:
    """sent_id, split, gold, candidates: N segmentations, each with its best tags and the sum of both log-likelihoods, within the row."""
    listed = lambda cands, offsets: pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), cands)
    return _candidates(spark, sf_dir, n, split, ["sent_id", "split", "gold"], f"candidates array<{CANDIDATE_SQL}>", listed)


def chosen(spark, sf_dir, sizes: tuple[int, ...], split: str | None = None, keep=("sent_id",), trained: tuple | None = None) -> DataFrame:
    """``keep`` and ``bests``: per size the best of the first so many candidates, as ``align.joint_best`` chooses. Only these leave the pass."""

    def pick(cands, offsets):
        total, rows = cands.field("total").to_numpy(zero_copy_only=False), len(offsets) - 1
        at = np.stack([align.best_of(total, offsets, n) for n in sizes], 1).reshape(-1)
        return pa.ListArray.from_arrays(pa.array(np.arange(rows + 1) * len(sizes), pa.int32()), cands.take(pa.array(at)))

    return _candidates(spark, sf_dir, max(sizes), split, list(keep), f"bests array<{CANDIDATE_SQL}>", pick, trained)


def best_chosen(spark, sf_dir, n: int) -> DataFrame:
    return chosen(spark, sf_dir, (n,)).select("sent_id", F.element_at("bests", 1).alias("best"))


@query()
def joint_best(spark, sf_dir):
    """Best of N segmentations by the sum of segmentation and tagging log-likelihood."""
    return best_chosen(spark, sf_dir, N_BEST).select("sent_id", "best.rank", F.round("best.total", 6).alias("score"), F.array_join("best.words", " ").alias("words"), F.array_join("best.tags", " ").alias("tags"))


@query()
def pipeline_top1(spark, sf_dir):
    """The same without candidates: the first segmentation is taken."""
    return best_chosen(spark, sf_dir, 1).select("sent_id", F.round("best.total", 6).alias("score"), F.array_join("best.words", " ").alias("words"), F.array_join("best.tags", " ").alias("tags"))


@query()
def ablation_nbest(spark, sf_dir):
    """Segmentation scores on the held-out part with the joint choice among N; both models are trained on all of the nine tenths."""
    sizes = (1, 2, 5, 10)
    found = chosen(spark, sf_dir, sizes, "test", ["gold"], (whole_segment_model(spark, sf_dir), whole_tag_model(spark, sf_dir))).select("gold", F.posexplode("bests").alias("i", "best"))
    rows = found.select("gold", F.element_at(F.array(*map(F.lit, sizes)), F.col("i") + 1).alias("n"), F.col("best.words").alias("pred"))
    return evaluate.segmentation_prf(rows, "gold", "pred", ["n"]).select("n", "p", "r", "f")


def _compare(name, model, spark, sf_dir):
    return accuracy(model.decode(tag_rows(spark, sf_dir, source=gold_of(spark, sf_dir, "test"), keep=["gold"]), ["gold"]), []).select(F.lit(name).alias("family"), "accuracy")


@query()
def memm_pos(spark, sf_dir):
    model = ChainModel.fit_memm(_low_bits(spark, sf_dir, sample_of(spark, sf_dir, SMALL_SAMPLE)), tag_labels(spark, sf_dir))
    return accuracy(model.decode(_low_bits(spark, sf_dir, gold_of(spark, sf_dir, "test")), ["gold"]), []).select(F.lit("memm").alias("family"), "accuracy")


@query()
def svm_pos(spark, sf_dir):
    model = ChainModel.fit_svm(_low_bits(spark, sf_dir, sample_of(spark, sf_dir, SMALL_SAMPLE)), tag_labels(spark, sf_dir))
    return accuracy(model.decode(_low_bits(spark, sf_dir, gold_of(spark, sf_dir, "test")), ["gold"]), []).select(F.lit("svm").alias("family"), "accuracy")


def _low_bits(spark, sf_dir, source: DataFrame, bits: int = 14) -> DataFrame:
    return tag_rows(spark, sf_dir, source=source, keep=["gold", "labels"], bits=bits)


@query()
def perceptron_pos(spark, sf_dir):
    labels = tag_labels(spark, sf_dir)
    model = _fit(tag_rows(spark, sf_dir, source=sample_of(spark, sf_dir, SMALL_SAMPLE)), labels, PerceptronTrainer(labels))
    return _compare("perceptron", model, spark, sf_dir)


@query()
def ablation_groups(spark, sf_dir):
    """Phrase F on the held-out part with one group of chunk templates left out; every model is trained on all of the nine tenths."""
    names = ["all", *templates.CHUNK_GROUPS]
    number = {id(t): i for i, t in enumerate(templates.CHUNK)}
    choices = [[number[id(t)] for t in (templates.CHUNK if name == "all" else templates.without(name))] for name in names]
    train = chunk_rows(spark, sf_dir, source=gold_of(spark, sf_dir, "train"), keep=["labels"])
    models = kept(spark, sf_dir, "groups", lambda: CRFTrainer(IOB, iterations=10).fit_each(train, choices))

    def run(_, batch, *__):
        found = [model.best(batch.only(columns))[0] for model, columns in zip(models, choices)]
        rows, n = len(batch.which), len(names)
        by_row = pa.array(np.arange(rows * n).reshape(n, rows).T.reshape(-1))  # the models' answers for a row, side by side
        return [pa.ListArray.from_arrays(pa.array(np.arange(rows + 1) * n, pa.int32()), pa.concat_arrays(found).take(by_row))]

    # Windows that the model of all templates can't tell apart are equal for the others, too: they have no further features.
    test = chunk_rows(spark, sf_dir, source=gold_of(spark, sf_dir, "test"), keep=["base"])
    rows = models[0].map_rows(test, ["base"], "tags array<array<string>>", run).select("base", F.posexplode_outer("tags").alias("i", "tags"))
    pred = rows.select(F.element_at(F.array(*map(F.lit, names)), F.col("i") + 1).alias("without"), "base", codecs.iob_to_spans(F.col("tags")).alias("pred"))
    wanted = spark.createDataFrame([(name,) for name in names], "without string")
    return wanted.join(evaluate.bracket_micro(pred, "base", "pred", ["without"]), "without", "left").select("without", "p", "r", "f")


@query()
def ablation_lexicon(spark, sf_dir):
    """Segmentation by maximum matching with a tenth, half and all of the lexicon, and with the user lexicon added."""
    g = grammar.grammar_corpus(spark, sf_dir)
    full, user = lexicon.system_lexicon(g), lexicon.user_lexicon(g)
    n = full.count()
    sents = gold(spark, sf_dir).where("split = 'test'").select(F.col("words.form").alias("gold"), chars.fold_variants(F.col("text")).alias("plain"))
    out = None
    for name, lex in (("10 %", full.orderBy(F.desc("cnt"), "word").limit(max(1, n // 10))), ("50 %", full.orderBy(F.desc("cnt"), "word").limit(max(1, n // 2))), ("100 %", full), ("100 % + user", lexicon.with_user_lexicon(full, user))):
        found = lexicon.max_match(sents.select(F.col("gold").alias("key"), "plain"), lex, id_col="key", text_col="plain")
        part = evaluate.segmentation_prf(found, "key", "words", []).select(F.lit(name).alias("lexicon"), "p", "r", "f")
        out = part if out is None else out.unionByName(part)
    return out


@query()
def shift_without_xde(spark, sf_dir):
    """Chunkers trained and tested with and without the XDE frame: what a shift of phrase types costs."""
    every, out = gold(spark, sf_dir), None
    for trained in ("with", "without"):
        source = sampled(every if trained == "with" else every.where("frame <> 1"), SMALL_SAMPLE)
        model = CRFTrainer(IOB, iterations=10).fit_sample(chunk_rows(spark, sf_dir, source=source, keep=["labels"]), SMALL_SAMPLE)
        for tested in ("with", "without"):
            test = chunk_rows(spark, sf_dir, source=every.where("split = 'test'" + ("" if tested == "with" else " and frame <> 1")), keep=["base"])
            pred = model.decode(test, ["base"]).withColumn("pred", codecs.iob_to_spans(F.col("tags")))
            part = evaluate.bracket_micro(pred, "base", "pred").select(F.lit(trained).alias("trained"), F.lit(tested).alias("tested"), "p", "r", "f")
            out = part if out is None else out.unionByName(part)
    return out


def verbs(spark, sf_dir) -> dict[str, list[str]]:
    """Verbs of the system lexicon with their tags: the words whose doubled form is a compound."""
    tags = {w: [t for t in p.split("_") if t.startswith("V")] for w, p in _system(spark, sf_dir).items()}
    return {**compound.REDUPLICATED, **{w: v for w, v in tags.items() if v and len(w) == 2}}


def parsed(best: DataFrame, spark, sf_dir, keep: list[str]) -> DataFrame:
    """keep..., tokens (with parts), spans: compounds and chunks for rows with ``words`` as (form, pos)."""
    built = compound.build_compounds(best.select(*keep, "words"), verbs(spark, sf_dir), keep=keep)
    rows = token_ids(built.where(F.size("tokens") > 0), "tokens", [*keep, "tokens"])
    decoded = chunk_model(spark, sf_dir).decode(rows, [*keep, "tokens"])
    return decoded.select(*keep, "tokens", codecs.iob_to_spans(F.col("tags")).alias("spans"))


def pairs(words="words", tags="tags"):
    return F.zip_with(words, tags, lambda f, p: F.struct(f.alias("form"), p.alias("pos")))


@query()
def parse(spark, sf_dir):
    """Raw text to bracketed base phrases: normalise, segment, tag, choose jointly, build compounds, chunk."""
    done = parsed(best_chosen(spark, sf_dir, N_BEST).select("sent_id", pairs("best.words", "best.tags").alias("words")), spark, sf_dir, ["sent_id"])
    return done.select("sent_id", chunk.render_brackets(F.col("tokens"), F.col("spans")).alias("text"))


def given_words(spark, sf_dir, split: str | None = None, n: int = 3) -> DataFrame:
    """sent_id, split, base, full, given, words, dist, spans: words are given; tags are predicted.

    Each of the n best tag sequences makes two candidates, with compounds built and as it is; the one closest to
    the given words is kept (then the likelier, then the one with compounds) and chunked. Candidates stay in their row.
    """
    source = gold(spark, sf_dir)
    source = source.where(F.col("split") == split) if split else source
    rows = source.select("sent_id", "split", "base", "full", F.col("words.form").alias("forms"), F.col("tokens.form").alias("given"))
    keep = ["sent_id", "split", "base", "full", "given", "forms"]
    best = tag_model(spark, sf_dir).nbest(word_ids(rows, _system(spark, sf_dir), "forms", keep), keep, n)
    known, kind = verbs(spark, sf_dir), pa.list_(pa.struct([("form", pa.string()), ("pos", pa.string())]))

    def run(batches):
        for t in batches:
            at = {name: t.column(i) for i, name in enumerate(t.schema.names)}
            chosen, dists = [], []
            for given, forms, found in zip(at["given"].to_pylist(), at["forms"].to_pylist(), at["nbest"].to_pylist()):
                cands = []
                for c in found or []:
                    plain = list(zip(forms, c["tags"]))
                    merged = [(f, p) for f, p, _ in compound.compounds_of(plain, known)]
                    for k, x in enumerate((merged, plain)):
                        cands.append((0 if [f for f, _ in x] == given else evaluate.edit_distance([f for f, _ in x], given), -c["loglik"], 2 * c["rank"] + k, x))
                dist, _, _, x = min(cands, key=lambda c: c[:3], default=(0, 0, 0, []))
                chosen.append([{"form": f, "pos": p} for f, p in x])
                dists.append(dist)
            yield pa.RecordBatch.from_arrays([*[at[k] for k in keep[:-1]], pa.array(chosen, kind), pa.array(dists, pa.int32())], names=[*keep[:-1], "words", "dist"])

    kinds = ", ".join(f"`{k}` {best.schema[k].dataType.simpleString()}" for k in keep[:-1])
    picked = best.mapInArrow(run, kinds + ", words array<struct<form:string,pos:string>>, dist int")
    decoded = chunk_model(spark, sf_dir).decode(token_ids(picked.where(F.size("words") > 0), "words", [*keep[:-1], "words", "dist"]), [*keep[:-1], "words", "dist"])
    return decoded.withColumn("spans", codecs.iob_to_spans(F.col("tags"))).drop("tags", "score")


@query()
def parse_given_words(spark, sf_dir):
    """Words are given: candidates of tagging and compounds, the closest to the given words is kept, then chunked."""
    return given_words(spark, sf_dir).select("sent_id", "dist", codecs.show_tokens(F.col("words")).alias("tokens"), codecs.show_spans(F.col("spans")).alias("spans"))


@query(f"""WITH {GTOK4_SQL}, sp AS (SELECT sent_id, split_part(x, ':', 1) AS type, split_part(x, ':', 2)::INTEGER AS s, split_part(x, ':', 3)::INTEGER AS e FROM (SELECT sent_id, unnest(string_split(base_str, ' ')) AS x FROM g) WHERE x <> '')
SELECT t.sent_id, string_agg(coalesce('<' || o.type || '>', '') || form || '(' || pos || ')' || coalesce('</' || c.type || '>', ''), ' ' ORDER BY i) AS text
FROM g4 t LEFT JOIN sp o ON o.sent_id = t.sent_id AND o.s = t.i LEFT JOIN sp c ON c.sent_id = t.sent_id AND c.e = t.i + 1 GROUP BY t.sent_id""")
def render_brackets(spark, sf_dir):
    """Gold brackets of the base layer as text."""
    rows = gold(spark, sf_dir).select("sent_id", F.transform("tokens", lambda t: F.struct(t["form"].alias("form"), t["pos"].alias("pos"), F.array().cast("array<struct<form:string,pos:string>>").alias("parts"))).alias("tokens"), "base")
    return rows.select("sent_id", chunk.render_brackets(F.col("tokens"), F.col("base")).alias("text"))


def _packs(batches):
    """(keys, sentences of words) of about POSITIONS words."""
    held, n = [], 0
    for b in batches:
        for lo, hi in features.slices(features.positions(b.column(1))):
            part = [c.slice(lo, hi - lo) for c in b.columns]
            size = int(features.positions(part[1])[-1])
            if held and n + size > features.POSITIONS:
                yield [pa.concat_arrays(c) for c in zip(*held)]
                held, n = [], 0
            held, n = [*held, part], n + size
    if held:
        yield [pa.concat_arrays(c) for c in zip(*held)]


def _pack(*parts) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([pickle.dumps(parts)], pa.binary())], names=["b"])


def _unpacked(batches):
    for b in batches:
        for blob in b.column(0):
            yield pickle.loads(blob.as_py())


TOKEN = [("form", pa.string()), ("pos", pa.string())]


def built_all(forms: pa.ListArray, tags: np.ndarray, names: list[str], doubled: dict[str, list[str]]) -> tuple[pa.ListArray, np.ndarray, np.ndarray]:
    """(tokens (form, pos) of all sentences, compounds in each, place of every sentence among them); ``tags`` are numbers of ``names``. Those without compounds are left as they are."""
    flat, offsets = features.flat(forms)
    codes, words = features.coded(flat)
    some = compound.touched(codes, words, tags, names, offsets, doubled)
    rest = np.setdiff1d(np.arange(len(forms)), some)
    given = pa.StructArray.from_arrays([flat, pa.array(names, pa.string()).take(pa.array(tags))], fields=list(pa.struct(TOKEN)))
    left = pa.ListArray.from_arrays(pa.array(offsets.astype(np.int32)), given).take(pa.array(rest))
    form, pos, sizes, compounds = [], [], [0], []
    for i in some.tolist():
        lo, hi = offsets[i], offsets[i + 1]
        tokens = compound.compounds_of([(words[f], names[t]) for f, t in zip(codes[lo:hi].tolist(), tags[lo:hi].tolist())], doubled)
        form += [t[0] for t in tokens]
        pos += [t[1] for t in tokens]
        sizes.append(len(form))
        compounds.append(sum(bool(t[2]) for t in tokens))
    made = pa.StructArray.from_arrays([pa.array(form, pa.string()), pa.array(pos, pa.string())], fields=list(pa.struct(TOKEN)))
    out = pa.concat_arrays([left, pa.ListArray.from_arrays(pa.array(sizes, pa.int32()), made)])
    return out, np.concatenate([np.zeros(len(rest), np.int64), np.array(compounds, np.int64)]), np.argsort(np.concatenate([rest, some]))


def coverage(pieces: DataFrame, key: str, spark, sf_dir) -> DataFrame:
    """key, tokens, compounds, phrases, covered: sentences of words through tagger, compounds and chunker.

    Equal sentences of a pack are read once. Packs go from pass to pass, and of each sentence only counts leave the last.
    """
    tagger, chunker, known, doubled = tag_model(spark, sf_dir), chunk_model(spark, sf_dir), _system(spark, sf_dir), verbs(spark, sf_dir)
    opens = np.array([t.startswith("B-") for t in IOB])
    types = np.unique([t[2:] for t in IOB], return_inverse=True)[1]

    def batch_of(model, made, names, parts):
        windows, at, offsets = features.windows_of(made, names, parts, BITS)
        windows, at = model.weighed.alike(windows, at)
        return Batch(windows, offsets, at=at)

    def labels_of(model, batch):
        labels = listed(pa.array(model.best_labels(batch)[0]), batch.lengths).take(pa.array(batch.which))
        return np.asarray(labels.flatten(), np.int64)

    def tag(batches):
        for keys, forms in _packs(batches):
            flat, offsets = features.flat(forms)
            same = Batch(np.zeros((0, 1), np.int64), offsets, at=features.coded(flat)[0])
            forms = forms.take(pa.array(same.first))
            labels = labels_of(tagger, batch_of(tagger, features.word_items(forms, known), features.WORD_FIELDS, templates.TAG))
            yield _pack(keys, same.which, forms, labels)

    def build(batches):
        for keys, which, forms, labels in _unpacked(batches):
            tokens, compounds, place = built_all(forms, labels, tagger.labels, doubled)
            yield _pack(keys, place[which], tokens, compounds)

    def count(batches):
        for keys, which, tokens, compounds in _unpacked(batches):
            labels = labels_of(chunker, batch_of(chunker, features.token_items(tokens), features.TOKEN_FIELDS, templates.CHUNK))
            offsets = features.flat(tokens)[1]
            inside = labels != IOB.index("O")
            fresh = inside & opens[labels]
            fresh[1:] |= inside[1:] & (types[labels[1:]] != types[labels[:-1]])
            begin = offsets[:-1][np.diff(offsets) > 0]
            fresh[begin] = inside[begin]
            of = lambda x: np.diff(np.concatenate([[0], np.cumsum(x)])[offsets])
            found = [x[which] for x in (np.diff(offsets), compounds, of(fresh), of(inside))]
            real = pa.array(found[0] > 0)
            yield pa.RecordBatch.from_arrays([c.filter(real) for c in (keys, *[pa.array(x.astype(np.int32)) for x in found])], names=[key, *COUNTS])

    packs = pieces.select(key, "forms").mapInArrow(tag, "b binary").mapInArrow(build, "b binary")
    return packs.mapInArrow(count, f"`{key}` {pieces.schema[key].dataType.simpleString()}, " + ", ".join(f"{c} int" for c in COUNTS))


COUNTS = ["tokens", "compounds", "phrases", "covered"]


def covered_by(rows: DataFrame, by: str) -> DataFrame:
    """by, sents, tokens, compounds, phrases, share of tokens inside phrases."""
    total = rows.groupBy(by).agg(F.count(F.lit(1)).alias("sents"), *[F.sum(c).alias(c) for c in COUNTS])
    return total.withColumn("share", evaluate.ratio(F.col("covered"), F.col("tokens"))).drop("covered")


@query()
def parse_pages(spark, sf_dir):
    """Open text: tagger, compounds and chunker over the sentences of pages, as coverage (there is no truth for them)."""
    from seqphrase.plans.relational import _STRIP

    text = table(spark, sf_dir, "pages").select("page_id", F.regexp_replace("html", _STRIP, " ").alias("text"))
    pieces = surface.split_sentences(text).select("page_id", "sent_no", F.col("words").alias("forms"))
    return covered_by(coverage(pieces, "page_id", spark, sf_dir), "page_id")


@query()
def stream_parse(spark, sf_dir):
    """Documents arriving as a stream, cut into sentences, tagged, compounded and chunked in the micro-batch."""
    from seqphrase.streaming.events import run_to_end

    docs = stream_table(spark, sf_dir, "documents").select("doc_id", "text")
    pieces = surface.split_sentences(docs).select("doc_id", "sent_no", F.col("words").alias("forms"))
    return covered_by(run_to_end(coverage(pieces, "doc_id", spark, sf_dir)), "doc_id")
