"""Queries of the language-model use: vocabulary, trigrams, perplexity, unknown words, rescoring, word errors."""

from __future__ import annotations

from pyspark.sql import functions as F

from seqphrase.functions import chars
from seqphrase.operators import evaluate, ngram_lm, surface
from seqphrase.operators.surface import T_SQL
from seqphrase.registry import query
from seqphrase.sources.tables import table

VOCABULARY = 60_000
_LM_SQL = f"""{T_SQL}, vocab AS (SELECT w AS word, count(*) AS cnt FROM w WHERE split = 'train' GROUP BY w ORDER BY cnt DESC, word LIMIT {VOCABULARY})"""
_TRI_SQL = f"""{_LM_SQL}, m AS (SELECT doc_id, i, CASE WHEN word IS NULL THEN '<unk>' ELSE w END AS w3 FROM w LEFT JOIN vocab ON w = word WHERE split = 'train'),
tri AS (SELECT coalesce(lag(w3, 2) OVER d, '<s>') AS w1, coalesce(lag(w3) OVER d, '<s>') AS w2, w3 FROM m WINDOW d AS (PARTITION BY doc_id ORDER BY i)),
c3 AS (SELECT w1, w2, w3, count(*) AS c3 FROM tri GROUP BY ALL)"""
_A, _B, _C, _D = ngram_lm.LAMBDAS
_TURNS_SQL = f"""turns AS (SELECT conv_id, turn, role, regexp_extract_all(text, '{chars.TOKEN}') AS words FROM conversations),
tw AS (SELECT conv_id, turn, role, unnest(words) AS w, unnest(range(len(words))) AS i FROM turns)"""
_SCORED_SQL = f"""{_TRI_SQL}, {_TURNS_SQL},
tm AS (SELECT conv_id, turn, role, i, CASE WHEN word IS NULL THEN '<unk>' ELSE w END AS w3 FROM tw LEFT JOIN vocab ON w = word),
tt AS (SELECT conv_id, turn, role, i, coalesce(lag(w3, 2) OVER d, '<s>') AS w1, coalesce(lag(w3) OVER d, '<s>') AS w2, w3 FROM tm WINDOW d AS (PARTITION BY conv_id, turn, role ORDER BY i)),
c12 AS (SELECT w1, w2, sum(c3) AS c12 FROM c3 GROUP BY ALL), c23 AS (SELECT w2, w3, sum(c3) AS c23 FROM c3 GROUP BY ALL), c2 AS (SELECT w2, sum(c23) AS c2 FROM c23 GROUP BY ALL), c1 AS (SELECT w3, sum(c23) AS c1 FROM c23 GROUP BY ALL),
tot AS (SELECT sum(c1) AS n, count(*) AS v FROM c1),
scored AS (SELECT tt.*, ln({_A} * coalesce(c3 / c12, 0) + {_B} * coalesce(c23 / c2, 0) + {_C} * coalesce(c1 / n, 0) + {_D} / (v + 1)) AS logp
  FROM tt LEFT JOIN c3 USING (w1, w2, w3) LEFT JOIN c12 USING (w1, w2) LEFT JOIN c23 USING (w2, w3) LEFT JOIN c2 USING (w2) LEFT JOIN c1 USING (w3) CROSS JOIN tot)"""


def training_words(spark, sf_dir):
    return surface.surface_corpus(spark, sf_dir).where("split = 'train'")


def vocabulary(spark, sf_dir):
    return ngram_lm.vocab(training_words(spark, sf_dir).select(F.explode("words").alias("word")), VOCABULARY)


def known_words(spark, sf_dir) -> list[str]:
    return ngram_lm.words_by_code(vocabulary(spark, sf_dir))


def model(spark, sf_dir, known):
    return ngram_lm.TrigramModel(ngram_lm.trigram_rows(ngram_lm.coded(training_words(spark, sf_dir), known, []), []))


def turns(spark, sf_dir):
    return table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", chars.tokens(F.coalesce("text", F.lit(""))).alias("words"))


def scored_turns(spark, sf_dir):
    key, known = ["conv_id", "turn", "role"], known_words(spark, sf_dir)
    return model(spark, sf_dir, known).score(ngram_lm.trigram_rows(ngram_lm.coded(turns(spark, sf_dir), known, key), key))


@query(f"WITH {_LM_SQL} SELECT count(*) AS words, sum(cnt)::BIGINT AS tokens, min(cnt) AS least FROM vocab")
def vocab_cutoff(spark, sf_dir):
    return vocabulary(spark, sf_dir).agg(F.count(F.lit(1)).alias("words"), F.sum("cnt").alias("tokens"), F.min("cnt").alias("least"))


@query(f"WITH {_TRI_SQL} SELECT w1, w2, w3, c3 FROM c3 WHERE c3 >= 2")
def trigram_counts(spark, sf_dir):
    """Trigrams seen at least twice in training (all are counted)."""
    known = known_words(spark, sf_dir)
    return ngram_lm.spelled(model(spark, sf_dir, known).c3.where("c3 >= 2").drop("ends"), known).select("w1", "w2", "w3", "c3")


@query(f"WITH {_SCORED_SQL} SELECT conv_id, turn, role, count(*) AS tokens, round(sum(logp), 4) AS logprob FROM scored GROUP BY ALL")
def lm_logprob(spark, sf_dir):
    return scored_turns(spark, sf_dir).groupBy("conv_id", "turn", "role").agg(F.count(F.lit(1)).alias("tokens"), F.round(F.sum("logp"), 4).alias("logprob"))


@query(f"WITH {_SCORED_SQL} SELECT role, count(*) AS tokens, round(exp(-avg(logp)), 4) AS ppl FROM scored GROUP BY role")
def perplexity(spark, sf_dir):
    return ngram_lm.perplexity(scored_turns(spark, sf_dir), ["role"])


@query(f"""WITH {_LM_SQL}, {_TURNS_SQL}, x AS (SELECT 'held_out' AS src, w FROM w WHERE split = 'test' UNION ALL SELECT 'conversations', w FROM tw UNION ALL SELECT 'benchmark', unnest(regexp_extract_all(text, '{chars.TOKEN}')) FROM benchmark)
SELECT src, count(*) AS tokens, sum((word IS NULL)::INT)::BIGINT AS oov, round(avg((word IS NULL)::INT), 6) AS rate FROM x LEFT JOIN vocab ON w = word GROUP BY src""")
def oov_rate(spark, sf_dir):
    held = surface.surface_corpus(spark, sf_dir).where("split = 'test'").select(F.lit("held_out").alias("src"), F.explode("words").alias("word"))
    said = turns(spark, sf_dir).select(F.lit("conversations").alias("src"), F.explode("words").alias("word"))
    bench = table(spark, sf_dir, "benchmark").select(F.lit("benchmark").alias("src"), F.explode(chars.tokens(F.col("text"))).alias("word"))
    known = vocabulary(spark, sf_dir).select("word", F.lit(1).alias("known"))
    missing = F.col("known").isNull().cast("int")
    rows = held.unionByName(said).unionByName(bench).join(known, "word", "left")
    return rows.groupBy("src").agg(F.count(F.lit(1)).alias("tokens"), F.sum(missing).alias("oov"), F.round(F.avg(missing), 6).alias("rate"))


@query(f"""WITH {T_SQL}, bw AS (SELECT item_id, regexp_extract_all(text, '{chars.TOKEN}') AS words FROM benchmark),
bs AS (SELECT DISTINCT array_to_string(words[i:i + 12], ' ') AS s FROM (SELECT words, unnest(range(1, len(words) - 11)) AS i FROM bw WHERE len(words) >= 13)),
ds AS (SELECT doc_id, array_to_string(words[i:i + 12], ' ') AS s FROM (SELECT doc_id, words, unnest(range(1, len(words) - 11)) AS i FROM t WHERE len(words) >= 13))
SELECT doc_id, count(*) AS hits FROM ds JOIN bs USING (s) GROUP BY doc_id""")
def leakage_guard(spark, sf_dir):
    """Documents that share 13 adjacent tokens with a benchmark item: to be left out of training."""
    bench = table(spark, sf_dir, "benchmark").select(chars.tokens(F.col("text")).alias("words"))
    grams = lambda df, *keep: df.select(*keep, F.explode(F.transform(surface.ngrams(F.col("words"), 13), lambda g: F.array_join(g, " "))).alias("s"))
    docs = grams(surface.surface_corpus(spark, sf_dir), "doc_id")
    return docs.join(grams(bench).distinct(), "s", "left_semi").groupBy("doc_id").agg(F.count(F.lit(1)).alias("hits"))




def hypotheses(spark, sf_dir):
    """conv_id, turn, role, rank, words: each turn as said (rank 2) and with recogniser errors (rank 1)."""
    base = turns(spark, sf_dir)
    wrong = ngram_lm.corrupted(F.col("words"), F.col("conv_id") + F.col("turn"))
    return base.select("conv_id", "turn", "role", F.inline(F.array(F.struct(F.lit(1).alias("rank"), wrong.alias("words")), F.struct(F.lit(2).alias("rank"), F.col("words").alias("words")))))


_RESCORE = f"""{_TRI_SQL}, {_TURNS_SQL},
bad AS (SELECT conv_id, turn, role, 1 AS rank, w, i, 0 AS j FROM tw WHERE (conv_id + turn + i) % 17 <> 0 AND (conv_id + turn + i) % 13 <> 0
  UNION ALL SELECT conv_id, turn, role, 1, 'zz', i, 0 FROM tw WHERE (conv_id + turn + i) % 17 <> 0 AND (conv_id + turn + i) % 13 = 0
  UNION ALL SELECT conv_id, turn, role, 1, w, i, 1 FROM tw WHERE (conv_id + turn + i) % 17 <> 0 AND (conv_id + turn + i) % 13 <> 0 AND (conv_id + turn + i) % 29 = 0),
hyp AS (SELECT * FROM bad UNION ALL SELECT conv_id, turn, role, 2, w, i, 0 FROM tw),
tm AS (SELECT conv_id, turn, role, rank, i, j, CASE WHEN word IS NULL THEN '<unk>' ELSE w END AS w3 FROM hyp LEFT JOIN vocab ON w = word),
tt AS (SELECT conv_id, turn, role, rank, coalesce(lag(w3, 2) OVER d, '<s>') AS w1, coalesce(lag(w3) OVER d, '<s>') AS w2, w3 FROM tm WINDOW d AS (PARTITION BY conv_id, turn, role, rank ORDER BY i, j)),
c12 AS (SELECT w1, w2, sum(c3) AS c12 FROM c3 GROUP BY ALL), c23 AS (SELECT w2, w3, sum(c3) AS c23 FROM c3 GROUP BY ALL), c2 AS (SELECT w2, sum(c23) AS c2 FROM c23 GROUP BY ALL), c1 AS (SELECT w3, sum(c23) AS c1 FROM c23 GROUP BY ALL),
tot AS (SELECT sum(c1) AS n, count(*) AS v FROM c1),
sc AS (SELECT conv_id, turn, role, rank, round(avg(ln({_A} * coalesce(c3 / c12, 0) + {_B} * coalesce(c23 / c2, 0) + {_C} * coalesce(c1 / n, 0) + {_D} / (v + 1))), 6) AS mean
  FROM tt LEFT JOIN c3 USING (w1, w2, w3) LEFT JOIN c12 USING (w1, w2) LEFT JOIN c23 USING (w2, w3) LEFT JOIN c2 USING (w2) LEFT JOIN c1 USING (w3) CROSS JOIN tot GROUP BY ALL)"""


@query(f"WITH {_RESCORE} SELECT conv_id, turn, role, arg_min(rank, struct_pack(a := -mean, b := rank))::INTEGER AS chosen FROM sc GROUP BY ALL")
def lm_rescore(spark, sf_dir):
    """Of two hypotheses of a turn the one with the higher mean log probability, ties to the lower rank."""
    key = ["conv_id", "turn", "role", "rank"]
    known = known_words(spark, sf_dir)
    rows = ngram_lm.coded(hypotheses(spark, sf_dir), known, key)
    scored = model(spark, sf_dir, known).score(ngram_lm.trigram_rows(rows, key)).groupBy(*key).agg(F.round(F.avg("logp"), 6).alias("mean"))
    return scored.groupBy("conv_id", "turn", "role").agg(F.min_by("rank", F.struct((-F.col("mean")).alias("a"), "rank")).alias("chosen"))


@query()
def wer_by_role(spark, sf_dir):
    """Word error rate of the corrupted turns, before and after rescoring."""
    base = turns(spark, sf_dir).select("conv_id", "turn", "role", "words")
    bad = hypotheses(spark, sf_dir).where("rank = 1").select("conv_id", "turn", "role", F.col("words").alias("hyp"))
    chosen = lm_rescore(spark, sf_dir)
    both = base.join(bad, ["conv_id", "turn", "role"]).join(chosen, ["conv_id", "turn", "role"])
    rows = both.select("role", "words", F.inline(F.array(F.struct(F.lit("first").alias("stage"), F.col("hyp").alias("hyp")), F.struct(F.lit("rescored").alias("stage"), F.when(F.col("chosen") == 1, F.col("hyp")).otherwise(F.col("words")).alias("hyp")))))
    return evaluate.word_error_rate(evaluate.word_errors(rows, "words", "hyp", ["role", "stage"]), ["role", "stage"])
