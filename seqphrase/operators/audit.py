"""Consistency audit of a segmented corpus: what is written both as one word and as two, and its repair."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from seqphrase.operators.surface import ngram_counts

#: Tags of words that the audit leaves out: numbers and measures combine freely.
EXCLUDED = ("Nf", "Neu")
#: Repairs need a writing so many times as frequent as the other: words that are written both ways about as often are ambiguous, not wrong.
CLEAR = 4


def split_merge_conflicts(corpus: DataFrame, by: list[str]) -> DataFrame:
    """by..., w1, w2, split_cnt, merged_cnt: adjacent pairs whose concatenation is also one word of the corpus."""
    pairs = ngram_counts(corpus, 2, by).withColumnRenamed("cnt", "split_cnt").withColumn("word", F.concat("w1", "w2"))
    words = ngram_counts(corpus, 1, by).select(*by, F.col("w1").alias("word"), F.col("cnt").alias("merged_cnt"))
    return pairs.join(words, [*by, "word"]).drop("word")


def without_tags(tokens_col: str, tags=EXCLUDED):
    """Words of tagged tokens, with a break (null) where a tag is excluded, so that no pair crosses it."""
    return F.transform(tokens_col, lambda t: F.when(~t["pos"].isin(*tags), t["form"]))


def always_split(corpus: DataFrame, lexicon: DataFrame, by: list[str]) -> DataFrame:
    """Pairs that the corpus never writes as one word though the lexicon has it."""
    pairs = ngram_counts(corpus, 2, by).withColumn("word", F.concat("w1", "w2"))
    whole = corpus.select(*by, F.explode_outer("words").alias("word")).distinct()
    return pairs.join(lexicon.select("word").distinct(), "word", "left_semi").join(whole, [*by, "word"], "left_anti").select(*by, "w1", "w2", "cnt")


def affix_candidates(words: DataFrame, by: list[str], least: int) -> DataFrame:
    """edge, side, n_words: word edges of two characters that many different words share."""
    long = words.where(F.length("word") >= 5)
    sides = F.array(F.struct(F.left("word", F.lit(2)).alias("edge"), F.lit("prefix").alias("side")), F.struct(F.right("word", F.lit(2)).alias("edge"), F.lit("suffix").alias("side")))
    return long.select(*by, "word", F.inline(sides)).groupBy(*by, "edge", "side").agg(F.countDistinct("word").alias("n_words")).where(F.col("n_words") >= least)


def majority_decisions(conflicts: DataFrame, margin: int = 1) -> DataFrame:
    """word, w1, w2 and whether to split it: it must be written as two more than ``margin`` times as often, ties stay merged."""
    return conflicts.select(F.concat("w1", "w2").alias("word"), "w1", "w2", (F.col("split_cnt") > margin * F.col("merged_cnt")).alias("cut"))


def repair(corpus: DataFrame, decisions: DataFrame, words: str = "words", key: str = "sent_id") -> DataFrame:
    """Adds ``repaired`` and ``changed``: merged words that the decisions cut are written as two.

    Only the decisions that cut are joined; rows meet them by word, and the rewritten words come
    back by sentence. A word with several cuts takes the first by spelling.
    """
    cuts = decisions.where("cut").groupBy("word").agg(F.min(F.struct("w1", "w2")).alias("pair"))
    wanted = corpus.select(key, F.explode_outer(F.array_distinct(words)).alias("word")).join(cuts, "word")
    per_row = wanted.groupBy(key).agg(F.map_from_entries(F.collect_list(F.struct("word", "pair"))).alias("__m"))
    joined = corpus.join(per_row, key, "left")
    split = lambda w: F.when(F.col("__m")[w].isNotNull(), F.array(F.col("__m")[w]["w1"], F.col("__m")[w]["w2"])).otherwise(F.array(w))
    return joined.withColumn("repaired", F.when(F.col("__m").isNull(), F.col(words)).otherwise(F.flatten(F.transform(words, split)))).withColumn("changed", F.col("__m").isNotNull()).drop("__m")
