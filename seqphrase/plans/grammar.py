"""Queries on the grammar corpus: layers, codecs of spans, compounds, taggers and segmenters."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from seqphrase.functions import chars, codecs
from seqphrase.operators import chunk, compound, grammar, hmm
from seqphrase.operators.grammar import G_SQL
from seqphrase.plans.text import _COARSE, GTOK4_SQL, GTOK_SQL
from seqphrase.registry import query


def corpus(spark, sf_dir):
    return grammar.grammar_corpus(spark, sf_dir)


@query(f"WITH {G_SQL} SELECT sent_id, split, frame, text FROM g")
def g_corpus(spark, sf_dir):
    return grammar.grammar_corpus(spark, sf_dir, check_unique=True).select("sent_id", "split", "frame", "text")


@query(f"WITH {GTOK_SQL} SELECT sent_id, i::INTEGER AS i, form, pos FROM gt")
def g_tokens(spark, sf_dir):
    return grammar.exploded(corpus(spark, sf_dir)).select("sent_id", "i", "form", "pos")


@query(f"""WITH {G_SQL} SELECT month(o_orderdate)::INTEGER AS month, isodow(l_shipdate)::INTEGER AS weekday, date_diff('day', o_orderdate, l_shipdate)::INTEGER AS days, count(*) AS cnt FROM g GROUP BY ALL""")
def g_dates(spark, sf_dir):
    weekday = F.weekday("l_shipdate") + 1
    return corpus(spark, sf_dir).groupBy(F.month("o_orderdate").alias("month"), weekday.alias("weekday"), F.datediff("l_shipdate", "o_orderdate").alias("days")).agg(F.count(F.lit(1)).alias("cnt"))


@query(f"WITH {G_SQL} SELECT split, frame, count(*) AS sents, sum(len(string_split(words_str, ' ')))::BIGINT AS words FROM g GROUP BY ALL")
def g_split_counts(spark, sf_dir):
    return corpus(spark, sf_dir).groupBy("split", "frame").agg(F.count(F.lit(1)).alias("sents"), F.sum(F.size(F.split("words_str", " "))).alias("words"))


_SPAN_ROWS = """sp AS (SELECT sent_id, split_part(x, ':', 1) AS type, split_part(x, ':', 2)::INTEGER AS start, split_part(x, ':', 3)::INTEGER AS "end" FROM (SELECT sent_id, unnest(string_split(base_str, ' ')) AS x FROM g))"""


def _through_tags(spark, sf_dir, scheme):
    rows = grammar.layers(corpus(spark, sf_dir))
    tags = codecs.spans_to_iob(F.col("base"), F.size("tokens"), scheme)
    back = rows.select("sent_id", tags.alias("tags")).withColumn("spans", codecs.iob_to_spans(F.col("tags")))
    return back.select("sent_id", F.inline_outer("spans"))


@query(f"WITH {G_SQL}, {_SPAN_ROWS} SELECT * FROM sp")
def iob_spans(spark, sf_dir):
    """Base spans after encoding to tags and decoding."""
    return _through_tags(spark, sf_dir, "IOB2")


@query(f"WITH {G_SQL}, {_SPAN_ROWS} SELECT * FROM sp")
def iobes_spans(spark, sf_dir):
    return _through_tags(spark, sf_dir, "IOBES")


@query(f"WITH {G_SQL}, {_SPAN_ROWS} SELECT CASE WHEN type IN ('ADVP', 'XDE') THEN 'XP' ELSE type END AS type, count(*) AS cnt FROM sp GROUP BY 1")
def merge_xp(spark, sf_dir):
    rows = grammar.layers(corpus(spark, sf_dir))
    return rows.select(F.explode_outer(codecs.merge_xp(F.col("base"))).alias("s")).groupBy(F.col("s.type").alias("type")).agg(F.count(F.lit(1)).alias("cnt"))


@query(f"""WITH {G_SQL}, sp AS (SELECT sent_id, split_part(x, ':', 1) AS type, split_part(x, ':', 2)::INTEGER AS start, split_part(x, ':', 3)::INTEGER AS "end" FROM (SELECT sent_id, unnest(string_split(full_str, ' ')) AS x FROM g))
SELECT * FROM sp a WHERE NOT EXISTS (SELECT 1 FROM sp b WHERE a.sent_id = b.sent_id AND a.start <= b.start AND b."end" <= a."end" AND b."end" - b.start < a."end" - a.start)""")
def base_spans(spark, sf_dir):
    """Innermost spans of the full brackets; they equal the base layer."""
    return grammar.layers(corpus(spark, sf_dir)).select("sent_id", F.inline_outer(codecs.base_spans(F.col("full"))))


@query(f"WITH {GTOK4_SQL} SELECT pos, {_COARSE} AS coarse, count(*) AS cnt FROM g4 GROUP BY ALL")
def coarse_pos(spark, sf_dir):
    counted = grammar.exploded(corpus(spark, sf_dir), "tokens_str").groupBy("pos").agg(F.count(F.lit(1)).alias("cnt"))
    return counted.select("pos", codecs.coarse_pos(F.col("pos")).alias("coarse"), "cnt")


@query(f"""WITH {GTOK4_SQL} SELECT context, count(*) AS cnt FROM (SELECT string_agg(pos, ' ') OVER (PARTITION BY sent_id ORDER BY i ROWS BETWEEN 2 PRECEDING AND 2 FOLLOWING) AS context FROM g4) GROUP BY context""")
def context_window(spark, sf_dir):
    around = Window.partitionBy("sent_id").orderBy("i").rowsBetween(-2, 2)
    rows = grammar.exploded(corpus(spark, sf_dir), "tokens_str").select(F.array_join(F.collect_list("pos").over(around), " ").alias("context"))
    return rows.groupBy("context").agg(F.count(F.lit(1)).alias("cnt"))


def constructed(spark, sf_dir):
    """sent_id, frame, tokens (with parts) built by the rules from the segmented layer."""
    return compound.build_compounds(grammar.layers(corpus(spark, sf_dir)).select("sent_id", "frame", "words"), compound.REDUPLICATED)


@query(f"WITH {G_SQL} SELECT sent_id, tokens_str AS tokens FROM g")
def dm_rules(spark, sf_dir):
    """Tokens after all rules; the oracle is the corpus' own layer."""
    return constructed(spark, sf_dir).select("sent_id", codecs.show_tokens(F.col("tokens")).alias("tokens"))


@query(f"""WITH {G_SQL}, r AS (SELECT unnest(CASE frame WHEN 0 THEN ['D3'] WHEN 4 THEN CASE WHEN l_suppkey % 3 = 0 THEN ['D3', 'D3'] ELSE ['D1'] END
 WHEN 5 THEN CASE l_linenumber % 3 WHEN 0 THEN ['D2', 'D3'] WHEN 1 THEN ['D3', 'D4'] ELSE ['D6'] END WHEN 6 THEN ['D3', 'D5']
 WHEN 7 THEN [CASE l_partkey % 5 WHEN 0 THEN 'K1' WHEN 1 THEN 'K2' WHEN 2 THEN 'K3' WHEN 3 THEN 'K4' ELSE 'K5' END] ELSE [] END) AS rule FROM g)
SELECT rule, count(*) AS cnt FROM r GROUP BY rule""")
def dm_rule_counts(spark, sf_dir):
    """Rules applied, by a table function joined to each sentence; the oracle derives them from the columns."""
    compound.register(spark)
    return spark.sql("SELECT rule, count(*) AS cnt FROM {g}, LATERAL explain_rules(words_str) GROUP BY rule", g=corpus(spark, sf_dir).select("words_str"))


@query(f"""WITH {G_SQL} SELECT left(split_part(tokens_str, ' ', 5), 4) AS word, count(*) AS cnt FROM g WHERE frame = 7 GROUP BY 1""")
def char_patterns(spark, sf_dir):
    rows = constructed(spark, sf_dir).select(F.explode_outer("tokens").alias("t")).where((F.length("t.form") == 4) & (F.col("t.pos") == "VH") & (F.size("t.parts") > 0))
    return rows.groupBy(F.col("t.form").alias("word")).agg(F.count(F.lit(1)).alias("cnt"))


_HMM_SQL = f"""{GTOK_SQL},
tr AS (SELECT * FROM gt WHERE split = 'train'),
pairs AS (SELECT coalesce(lag(pos) OVER (PARTITION BY sent_id ORDER BY i), '<s>') AS prev, pos AS tag FROM tr),
tc AS (SELECT prev, tag, count(*) AS cnt FROM pairs GROUP BY ALL),
tags AS (SELECT DISTINCT tag FROM tc),
tn AS (SELECT prev, sum(cnt) AS n FROM tc GROUP BY prev),
ts AS (SELECT tn.prev, tags.tag, round(ln((coalesce(cnt, 0) + CASE WHEN cnt IS NULL THEN 1.0 ELSE 1.0 END) / (n + (SELECT count(*) FROM tags))) * 65536)::BIGINT AS score FROM tn CROSS JOIN tags LEFT JOIN tc ON tc.prev = tn.prev AND tc.tag = tags.tag),
ec AS (SELECT form AS obs, pos AS tag, count(*) AS cnt FROM tr GROUP BY ALL),
en AS (SELECT tag, sum(cnt) AS n FROM ec GROUP BY tag),
es AS (SELECT obs, ec.tag, round(ln((cnt + 1.0) / (n + (SELECT count(DISTINCT obs) FROM ec))) * 65536)::BIGINT AS score FROM ec JOIN en USING (tag))"""


@query(f"WITH {_HMM_SQL} SELECT prev, tag, cnt FROM tc")
def hmm_counts(spark, sf_dir):
    return hmm.transition_counts(grammar.layers(corpus(spark, sf_dir)).where("split = 'train'").select(F.col("words.pos").alias("tags")))


@query(f"""WITH RECURSIVE {_HMM_SQL}, lines AS MATERIALIZED (SELECT sent_id, list(form ORDER BY i) AS forms FROM gt GROUP BY sent_id),
seqs AS MATERIALIZED (SELECT row_number() OVER () AS k, forms FROM (SELECT DISTINCT forms FROM lines)),
cand AS MATERIALIZED (SELECT DISTINCT form, coalesce(es.tag, tags.tag) AS tag, coalesce(es.score, 0) AS score FROM (SELECT DISTINCT form FROM gt) f LEFT JOIN es ON es.obs = form LEFT JOIN tags ON es.obs IS NULL),
moves AS MATERIALIZED (SELECT * FROM ts),
vit AS (SELECT k, forms, 1 AS i, c.tag AS tag, c.score + t.score AS score, c.tag AS path FROM seqs JOIN cand c ON c.form = forms[1] JOIN moves t ON t.prev = '<s>' AND t.tag = c.tag
  UNION ALL SELECT k, any_value(forms), i + 1, tag, max(score), arg_min(path || ' ' || tag, struct_pack(a := -score, b := before)) FROM (
    SELECT k, forms, i, c.tag AS tag, v.tag AS before, v.score + t.score + c.score AS score, v.path FROM vit v JOIN cand c ON c.form = forms[i + 1] JOIN moves t ON t.prev = v.tag AND t.tag = c.tag WHERE i < len(forms)) GROUP BY k, i, tag),
best AS (SELECT k, any_value(forms) AS forms, max(score) AS score, arg_min(path, struct_pack(a := -score, b := tag)) AS tags FROM vit WHERE i = len(forms) GROUP BY k)
SELECT sent_id, tags, score FROM lines JOIN best USING (forms)""")
def hmm_viterbi(spark, sf_dir):
    """Tags of every sentence by a tagger counted on the training part: the flagship query."""
    rows = grammar.layers(corpus(spark, sf_dir)).select("sent_id", "split", F.col("words.form").alias("obs"), F.col("words.pos").alias("tags"))
    tagger = hmm.HMMTagger.fit(rows.where("split = 'train'"))
    return tagger.decode(rows).select("sent_id", F.array_join("tags", " ").alias("tags"), "score")


def segmented(spark, sf_dir):
    """sent_id, split, frame, gold (words), pred (words by a character tagger counted on the training part)."""
    rows = grammar.layers(corpus(spark, sf_dir)).select("sent_id", "split", "frame", F.col("words.form").alias("gold"))
    coded = rows.select("*", chars.characters(F.array_join("gold", "")).alias("obs"), codecs.encode_tags(F.col("gold")).alias("tags"))
    tagger = hmm.HMMTagger.fit(coded.where("split = 'train'"))
    # The characters go along as the key's companion, so that no join is needed after decoding.
    keyed = coded.select(F.struct("sent_id", "split", "frame", "gold", "obs").alias("key"), "obs")
    return tagger.decode(keyed, id_col="key").select("key.sent_id", "key.split", "key.frame", "key.gold", codecs.decode_tags(F.col("key.obs"), F.col("tags")).alias("pred"))


@query()
def hmm_segment(spark, sf_dir):
    return segmented(spark, sf_dir).select("sent_id", F.array_join("pred", " ").alias("words"))


_UNIGRAM_SQL = f"""{GTOK_SQL}, uc AS (SELECT form, pos, count(*) AS cnt FROM gt WHERE split = 'train' GROUP BY ALL),
ut AS (SELECT form, arg_min(pos, struct_pack(a := -cnt, b := pos)) AS pred FROM uc GROUP BY form),
up AS (SELECT sent_id, split, i, gt.form, pos, coalesce(pred, 'Nb') AS pred FROM gt LEFT JOIN ut ON gt.form = ut.form)"""


def unigram_predicted(spark, sf_dir):
    tokens = grammar.exploded(corpus(spark, sf_dir))
    return hmm.unigram_tagger(tokens, tokens.where("split = 'train'"))


@query(f"WITH {_UNIGRAM_SQL} SELECT sent_id, i::INTEGER AS i, pred FROM up")
def unigram_tagger(spark, sf_dir):
    return unigram_predicted(spark, sf_dir).select("sent_id", "i", "pred")


@query(f"WITH {GTOK4_SQL}, {chunk.CHUNK_SQL} SELECT sent_id, string_agg(type || ':' || s || ':' || e, ' ' ORDER BY s) AS spans FROM pred GROUP BY sent_id")
def regex_chunker(spark, sf_dir):
    rows = grammar.layers(corpus(spark, sf_dir))
    return rows.select("sent_id", codecs.show_spans(chunk.regex_chunker(F.col("tokens.pos"))).alias("spans")).where("spans <> ''")
