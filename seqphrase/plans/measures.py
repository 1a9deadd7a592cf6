"""Queries on measures, with predictions that SQL can make: rule chunker, unigram tagger, maximum matching."""

from __future__ import annotations

from pyspark.sql import functions as F

from seqphrase.functions import chars, codecs
from seqphrase.functions.codecs import PHRASE_TYPES
from seqphrase.operators import align, chunk, evaluate, grammar, lexicon
from seqphrase.plans.grammar import _UNIGRAM_SQL, corpus, unigram_predicted
from seqphrase.plans.text import GTOK4_SQL, _match_sql
from seqphrase.registry import query


def chunked(spark, sf_dir):
    """sent_id, split, frame, base, full, pred: gold and rule-made spans side by side."""
    return grammar.layers(corpus(spark, sf_dir)).select("sent_id", "split", "frame", "base", "full", chunk.regex_chunker(F.col("tokens.pos")).alias("pred"))


_PRF = """round(tp / nullif(pred, 0), 6) AS p, round(tp / nullif(gold, 0), 6) AS r, round(2.0 * tp / nullif(gold + pred, 0), 6) AS f"""


def _spans(layer: str) -> str:
    return f"(SELECT sent_id, frame, split, split_part(x, ':', 1) AS type, split_part(x, ':', 2)::BIGINT AS s, split_part(x, ':', 3)::BIGINT AS e FROM (SELECT sent_id, frame, split, unnest(string_split({layer}, ' ')) AS x FROM g))"


def _matched(layer: str, name: str = "cells") -> str:
    """CTEs: per distinct span its gold and predicted counts."""
    return f"""{GTOK4_SQL}, {chunk.CHUNK_SQL}, gc AS (SELECT sent_id, frame, split, type, s, e, count(*) AS n FROM {_spans(layer)} GROUP BY ALL), pc AS (SELECT sent_id, frame, split, type, s, e, count(*) AS n FROM pred GROUP BY ALL),
{name} AS (SELECT coalesce(gc.sent_id, pc.sent_id) AS sent_id, coalesce(gc.frame, pc.frame) AS frame, coalesce(gc.split, pc.split) AS split, coalesce(gc.type, pc.type) AS type, coalesce(gc.n, 0) AS g, coalesce(pc.n, 0) AS p, least(coalesce(gc.n, 0), coalesce(pc.n, 0)) AS m
  FROM gc FULL JOIN pc ON gc.sent_id = pc.sent_id AND gc.type = pc.type AND gc.s = pc.s AND gc.e = pc.e)"""


_SUMS = "sum(m)::BIGINT AS tp, sum(g)::BIGINT AS gold, sum(p)::BIGINT AS pred"


@query(f"WITH {_UNIGRAM_SQL} SELECT split, count(*) AS tokens, sum((pos = pred)::INT)::BIGINT AS correct, round(avg((pos = pred)::INT), 6) AS accuracy FROM up GROUP BY split")
def pos_accuracy(spark, sf_dir):
    hit = (F.col("pos") == F.col("pred")).cast("int")
    return unigram_predicted(spark, sf_dir).groupBy("split").agg(F.count(F.lit(1)).alias("tokens"), F.sum(hit).alias("correct"), F.round(F.avg(hit), 6).alias("accuracy"))


@query(f"WITH {_UNIGRAM_SQL} SELECT pos AS gold, pred, count(*) AS cnt FROM up GROUP BY ALL")
def confusion(spark, sf_dir):
    return unigram_predicted(spark, sf_dir).groupBy(F.col("pos").alias("gold"), "pred").agg(F.count(F.lit(1)).alias("cnt"))


_SEG_SQL = _match_sql(False).replace("SELECT sent_id, step.words AS words FROM g JOIN step USING (plain) WHERE rest = ''", f"""SELECT * FROM (WITH
mm AS (SELECT split, regexp_replace(words_str, '/[A-Za-z]+', '', 'g') AS gold, step.words AS pred, sent_id FROM g JOIN step USING (plain) WHERE rest = ''),
gi AS (SELECT split, sent_id, w, i, sum(length(w)) OVER (PARTITION BY sent_id ORDER BY i) AS e FROM (SELECT split, sent_id, unnest(string_split(gold, ' ')) AS w, unnest(range(len(string_split(gold, ' ')))) AS i FROM mm)),
pi AS (SELECT split, sent_id, w, i, sum(length(w)) OVER (PARTITION BY sent_id ORDER BY i) AS e FROM (SELECT split, sent_id, unnest(string_split(pred, ' ')) AS w, unnest(range(len(string_split(pred, ' ')))) AS i FROM mm)),
n AS (SELECT split, (SELECT count(*) FROM gi JOIN pi ON gi.sent_id = pi.sent_id AND gi.e = pi.e AND gi.w = pi.w WHERE gi.split = s.split) AS tp, (SELECT count(*) FROM gi WHERE gi.split = s.split) AS gold, (SELECT count(*) FROM pi WHERE pi.split = s.split) AS pred FROM (SELECT DISTINCT split FROM mm) s)
SELECT split, tp, gold, pred, {_PRF}, round(abs(tp / pred - tp / gold), 6) AS gap FROM n)""")


@query(_SEG_SQL)
def segmentation_prf(spark, sf_dir):
    g = corpus(spark, sf_dir)
    sents = g.select(F.struct("split", "words_str").alias("key"), chars.fold_variants(F.col("text")).alias("text"))
    found = lexicon.max_match(sents, lexicon.system_lexicon(g), id_col="key").withColumnRenamed("words", "pred")
    both = found.select("key.split", codecs.parse_tokens(F.col("key.words_str"))["form"].alias("gold"), "pred")
    return evaluate.segmentation_prf(both, "gold", "pred", ["split"])


@query(f"WITH {_matched('base_str')}, t AS (SELECT coalesce(type, 'total') AS type, {_SUMS} FROM cells GROUP BY ROLLUP (type)) SELECT type, tp, gold, pred, {_PRF} FROM t")
def phrase_prf(spark, sf_dir):
    return evaluate.phrase_prf(chunked(spark, sf_dir), "base", "pred", PHRASE_TYPES)


@query(f"WITH {_matched('full_str')}, t AS (SELECT {_SUMS} FROM cells) SELECT tp, gold, pred, {_PRF} FROM t")
def bracket_micro(spark, sf_dir):
    return evaluate.bracket_micro(chunked(spark, sf_dir), "full", "pred")


@query(f"WITH {_matched('base_str')}, t AS (SELECT {_SUMS} FROM cells) SELECT tp, gold, pred, {_PRF} FROM t")
def bracket_base_only(spark, sf_dir):
    return evaluate.bracket_micro(chunked(spark, sf_dir), "base", "pred")


_MACRO = "SELECT round(p, 6) AS p, round(r, 6) AS r, round(2 * p * r / (p + r), 6) AS f FROM (SELECT avg(CASE WHEN pred > 0 THEN tp / pred END) AS p, avg(CASE WHEN gold > 0 THEN tp / gold END) AS r FROM t)"


@query(f"WITH {_matched('full_str')}, t AS (SELECT sent_id, {_SUMS} FROM cells GROUP BY sent_id) {_MACRO}")
def bracket_macro_sentence(spark, sf_dir):
    return evaluate.bracket_macro(chunked(spark, sf_dir), "full", "pred")


@query(f"WITH {_matched('full_str')}, t AS (SELECT type, {_SUMS} FROM cells GROUP BY type) {_MACRO}")
def bracket_macro_type(spark, sf_dir):
    return evaluate.bracket_macro(chunked(spark, sf_dir), "full", "pred", by="type", types=PHRASE_TYPES)


@query(f"""WITH {_matched('full_str')}, t AS (SELECT type, sum(g)::BIGINT AS truth, sum(m)::BIGINT AS matched FROM cells GROUP BY type), w AS (SELECT unnest(['S', 'VP', 'NP', 'GP', 'PP', 'XP']) AS type)
SELECT w.type, coalesce(truth, 0) AS truth, coalesce(matched, 0) AS matched, round(100.0 * matched / nullif(truth, 0), 2) AS ratio FROM w LEFT JOIN t USING (type)""")
def phrase_recovery(spark, sf_dir):
    """Recovered constituents; XP has no truth in the brackets and so no ratio."""
    return evaluate.phrase_recovery(chunked(spark, sf_dir), "full", "pred", ["S", "VP", "NP", "GP", "PP", "XP"])


@query(f"WITH {GTOK4_SQL} SELECT type, count(*) AS cnt, round(count(*) / sum(count(*)) OVER (), 6) AS share FROM {_spans('base_str')} GROUP BY type")
def type_share(spark, sf_dir):
    return evaluate.type_share(chunked(spark, sf_dir), "base")


@query(f"WITH {_matched('base_str')} SELECT type, frame, {_SUMS} FROM cells GROUP BY GROUPING SETS ((type, frame), (type), (frame), ())")
def prf_grouping_sets(spark, sf_dir):
    rows = evaluate.by_type(chunked(spark, sf_dir), "base", "pred", PHRASE_TYPES, ["frame"])
    return rows.groupingSets([["type", "frame"], ["type"], ["frame"], []], "type", "frame").agg(*[F.sum(c).alias(c) for c in ("tp", "gold", "pred")])


#: The same over the test part only, as the paper's evaluation does, with and without XDE in the truth.
@query(f"WITH {_matched('base_str')}, t AS (SELECT frame = 1 AS xde_frame, {_SUMS} FROM cells WHERE split = 'test' GROUP BY 1) SELECT xde_frame, tp, gold, pred, {_PRF} FROM t")
def shift_rule_chunker(spark, sf_dir):
    rows = chunked(spark, sf_dir).where("split = 'test'").select((F.col("frame") == 1).alias("xde_frame"), evaluate.matched(evaluate.keys(F.col("base")), evaluate.keys(F.col("pred"))).alias("tp"), F.size("base").alias("gold"), F.size("pred").alias("pred"))
    return evaluate.prf(rows.groupBy("xde_frame").agg(*[F.sum(c).alias(c) for c in ("tp", "gold", "pred")]))


_FORMS = "regexp_replace({}, '/[A-Za-z]+', '', 'g')"


@query(f"""WITH {GTOK4_SQL} SELECT sent_id, CASE WHEN {_FORMS.format('tokens_str')} = {_FORMS.format('words_str')} THEN 1 ELSE 2 END AS chosen, CASE WHEN raw_str = words_str THEN 0 ELSE 2 END AS dist FROM g""")
def align_to_given(spark, sf_dir):
    """Of two candidates (compounds built, words as they are) the one closest to the given raw words, ties to the first."""
    forms = lambda c: codecs.parse_tokens(F.col(c))["form"]
    cand = lambda rank, c: F.struct(F.lit(rank).alias("rank"), F.lit(0.0).alias("score"), forms(c).alias("words"))
    rows = corpus(spark, sf_dir).select("sent_id", forms("raw_str").alias("given"), F.array(cand(1, "tokens_str"), cand(2, "words_str")).alias("candidates"))
    return align.align_to_given(rows)


@query(f"WITH {GTOK4_SQL} SELECT frame, max(len(string_split(tokens_str, ' ')))::INTEGER AS longest, count(DISTINCT base_str) AS shapes FROM g4 JOIN g USING (sent_id, frame) GROUP BY frame")
def frame_shapes(spark, sf_dir):
    return corpus(spark, sf_dir).groupBy("frame").agg(F.max(F.size(F.split("tokens_str", " "))).alias("longest"), F.countDistinct("base_str").alias("shapes"))
