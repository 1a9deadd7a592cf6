"""Word n-gram language model: cut-off vocabulary, interpolated trigrams, perplexity, rescoring."""

from __future__ import annotations

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from seqphrase.sources.tables import staged

UNKNOWN, EDGE = "<unk>", "<s>"
#: A trigram is one long of three codes: words of the vocabulary by rank, from 2; below them the unknown word and the edge.
BITS = 20
MASK, UNKNOWN_CODE, EDGE_CODE = (1 << BITS) - 1, 1, 0
#: Fixed weights of trigram, bigram, unigram and uniform estimates.
LAMBDAS = (0.5, 0.3, 0.19, 0.01)


def vocab(words: DataFrame, size: int = 60_000) -> DataFrame:
    """word, cnt: the most frequent, ties by word."""
    return words.groupBy("word").agg(F.count(F.lit(1)).alias("cnt")).orderBy(F.desc("cnt"), "word").limit(size)


def words_by_code(vocabulary: DataFrame) -> list[str]:
    """The vocabulary at the driver: its size is fixed by ``vocab``."""
    words = [r["word"] for r in vocabulary.orderBy(F.desc("cnt"), "word").select("word").collect()]
    if len(words) > MASK - 1:
        raise ValueError("the vocabulary has more words than codes")
    return [EDGE, UNKNOWN, *words]


def coded(df: DataFrame, known: list[str], key: list[str], words: str = "words") -> DataFrame:
    """key..., codes: the words' codes, looked up within the row, so nothing is shuffled."""
    values = pa.array(known[2:], pa.string())

    def run(batches):
        for b in batches:
            lists = b.column(len(key))
            found = pc.add(pc.cast(pc.index_in(lists.flatten(), value_set=values), pa.int64()), 2)
            codes = pc.fill_null(found, UNKNOWN_CODE)
            sizes = pc.fill_null(pc.list_value_length(lists), 0)
            offsets = pa.concat_arrays([pa.array([0], pa.int32()), pc.cast(pc.cumulative_sum(sizes), pa.int32())])
            yield pa.RecordBatch.from_arrays([*b.columns[: len(key)], pa.ListArray.from_arrays(offsets, codes)], names=[*key, "codes"])

    kinds = "".join(f"`{k}` {df.schema[k].dataType.simpleString()}, " for k in key)
    return df.select(*key, words).mapInArrow(run, kinds + "codes array<bigint>")


def trigram_rows(df: DataFrame, key: list[str]) -> DataFrame:
    """key..., tri, last: one row per word with the two codes before it, edges before the first, and 1 for the last word: made in the row, without a window."""
    before = lambda i: F.when(i >= 0, F.get("codes", i)).otherwise(EDGE_CODE)
    last = lambda i: F.when(i == F.size("codes") - 1, 1).otherwise(0).cast("bigint")
    cell = lambda c, i: F.shiftleft(last(i), 3 * BITS).bitwiseOR(F.shiftleft(before(i - 2), 2 * BITS)).bitwiseOR(F.shiftleft(before(i - 1), BITS)).bitwiseOR(c)
    rows = df.where(F.size("codes") > 0).select(*key, F.explode_outer(F.transform("codes", cell)).alias("__t"))
    return rows.select(*key, F.col("__t").bitwiseAND((1 << 3 * BITS) - 1).alias("tri"), F.shiftright("__t", 3 * BITS).alias("last"))


def spelled(counts: DataFrame, known: list[str]) -> DataFrame:
    """Counts of trigrams with their words w1, w2, w3 in the place of ``tri``."""
    words = counts.sparkSession.createDataFrame(list(enumerate(known)), "code bigint, word string")
    for name, code in (("w1", F.shiftright("tri", 2 * BITS)), ("w2", F.shiftright("tri", BITS).bitwiseAND(MASK)), ("w3", F.col("tri").bitwiseAND(MASK))):
        counts = counts.withColumn("code", code).join(F.broadcast(words.withColumnRenamed("word", name)), "code").drop("code")
    return counts.drop("tri")


class TrigramModel:
    """Counts of trigrams and of pairs, both staged, and of words; probabilities come from chained left joins.

    A pair starts a trigram wherever it occurs but at the end of a row, so one count of pairs serves as c12 and,
    with those ends added, as c23. Pairs of edges end no trigram.
    """

    def __init__(self, rows: DataFrame):
        whole = (1 << 2 * BITS) - 1
        one = F.count(F.lit(1))
        self.c3 = staged(rows.groupBy("tri").agg(one.alias("c3"), F.sum("last").alias("ends")), "trigrams")
        first = F.struct(F.shiftright("tri", BITS).alias("pair"), F.col("c3").alias("c12"), F.col("c3").alias("c23"))
        ends = F.struct(F.col("tri").bitwiseAND(whole).alias("pair"), F.lit(0).cast("bigint").alias("c12"), F.col("ends").alias("c23"))
        both = self.c3.select(F.inline_outer(F.when(F.col("ends") > 0, F.array(first, ends)).otherwise(F.array(first))))
        self.pairs = staged(both.groupBy("pair").agg(F.sum("c12").alias("c12"), F.sum("c23").alias("c23")), "pairs")
        self.c12 = self.pairs.where("c12 > 0").select(F.col("pair").alias("w12"), "c12")
        self.c23 = self.pairs.where(F.col("pair") != (EDGE_CODE << BITS | EDGE_CODE)).select(F.col("pair").alias("w23"), "c23")
        self.c2 = self.c23.groupBy(F.shiftright("w23", BITS).alias("w2")).agg(F.sum("c23").alias("c2"))
        self.c1 = self.c23.groupBy(F.col("w23").bitwiseAND(MASK).alias("w1")).agg(F.sum("c23").alias("c1"))
        self.total = self.c1.agg(F.sum("c1").alias("n"), F.count(F.lit(1)).alias("v"))

    def score(self, rows: DataFrame) -> DataFrame:
        """Adds ``logp`` (natural) to rows with ``tri``. Distinct trigrams are looked up, then joined back."""
        wanted = rows.select("tri").distinct().join(self.c3.select("tri", "c3"), "tri", "left")
        wanted = wanted.select("*", F.shiftright("tri", BITS).alias("w12"), F.col("tri").bitwiseAND((1 << 2 * BITS) - 1).alias("w23"), F.shiftright("tri", BITS).bitwiseAND(MASK).alias("w2"), F.col("tri").bitwiseAND(MASK).alias("w1"))
        found = wanted.join(self.c12, "w12", "left").join(self.c23, "w23", "left")
        found = found.join(F.broadcast(self.c2), "w2", "left").join(F.broadcast(self.c1), "w1", "left").crossJoin(F.broadcast(self.total))  # a row per word of the vocabulary at most
        return rows.drop("last").join(found.select("tri", F.log(interpolated()).alias("logp")), "tri")


def interpolated() -> Column:
    a, b, c, d = LAMBDAS
    share = lambda num, den: F.coalesce(F.col(num) / F.col(den), F.lit(0.0))
    return F.lit(a) * share("c3", "c12") + F.lit(b) * share("c23", "c2") + F.lit(c) * share("c1", "n") + F.lit(d) / (F.col("v") + 1)


def perplexity(scored: DataFrame, by: list[str]) -> DataFrame:
    return scored.groupBy(*by).agg(F.count(F.lit(1)).alias("tokens"), F.round(F.exp(-F.avg("logp")), 4).alias("ppl"))


def corrupted(words: Column, seed: Column) -> Column:
    """Deterministic recogniser errors: token i of a turn dropped, replaced or doubled by its number."""

    def change(w, i):
        n = seed + i
        none = F.array().cast("array<string>")
        return F.when(n % 17 == 0, none).when(n % 13 == 0, F.array(F.lit("zz"))).when(n % 29 == 0, F.array(w, w)).otherwise(F.array(w))

    return F.flatten(F.transform(words, change))
