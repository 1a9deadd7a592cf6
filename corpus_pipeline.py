"""Corpus preparation: quality, exact and near duplicates, packing; each stage works on what the one before kept."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from seqphrase.llm import dedup, jaccard, packing, quality
from seqphrase.llm.common import crc32_of_id, split_by_filter, stage_table
from seqphrase.llm.queries import WORD_VOCABULARY, tokenizer_file

#: Documents that score below are rejected.
LEAST_QUALITY = 0.7


def keep_good(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality classifier does not reject. Labels of a fixed share of ids are left for evaluation."""
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").where(crc32_of_id("doc_id") % 4 != 2)
    model = quality.train(docs, labels)
    scored = quality.score(docs, model, score_col="__score")
    return scored.where(F.col("__score") >= LEAST_QUALITY).drop("__score")


def row_key(docs: DataFrame, null_last: bool):
    """Binary key of a row: sorts by doc_id, then by a digest of all columns. Only rows equal in every column share it."""
    digits = F.hex(F.col("doc_id").cast("bigint").bitwiseXOR(F.lit(-(1 << 63)).cast("bigint")))
    order = F.coalesce(F.concat(F.lit("00" if null_last else "01"), F.lpad(digits, 16, "0")), F.lit("01" if null_last else "00"))
    text = [F.col(f"`{c}`").cast("string") for c in docs.columns]
    whole = F.concat(*[F.coalesce(F.concat(F.octet_length(v).cast("string"), F.lit(":"), v), F.lit("-")) for v in text])
    return F.unhex(F.concat(order, F.substring(F.sha2(whole, 256), 1, 32)))


def one_of_each(docs: DataFrame, keyed: DataFrame, groups: DataFrame, survives: str) -> DataFrame:
    """Rows of ``docs`` whose key survives in ``groups`` (key in doc_id); of rows equal in every column one."""
    states = groups.groupBy(F.col("doc_id").alias("__gone")).agg(F.max(F.expr(survives)).alias("stays"), F.count(F.lit(1)).alias("n"))
    gone = stage_table(states.where("not stays or n > 1").select("__gone", "stays"), "gone")
    unsure, sure = split_by_filter(keyed, "__key", gone.select(F.col("__gone").alias("__key")))
    kept = sure.unionByName(unsure.join(gone, unsure["__key"] == gone["__gone"], "left_anti"))
    again = gone.where("stays")
    if not again.isEmpty():
        kept = kept.unionByName(unsure.join(again, unsure["__key"] == again["__gone"], "left_semi").dropDuplicates(["__key"]))
    return kept.select(*[F.col(f"`{c}`") for c in docs.columns])


def drop_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of equal texts one row stays: of the largest id, a null id being the least; of these by a digest of the row."""
    keyed = docs.withColumn("__key", row_key(docs, null_last=False))
    groups = dedup.duplicate_groups(keyed.select(F.col("__key").alias("doc_id"), "text"))
    return one_of_each(docs, keyed, groups, "kept")


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near duplicates one row stays: of the smallest id, a null id being the last; of these by a digest of the row."""
    keyed = docs.withColumn("__key", row_key(docs, null_last=True))
    groups = jaccard.near_duplicates(keyed.select(F.col("__key").alias("doc_id"), "text"))
    return one_of_each(docs, keyed, groups, "doc_id = component_id")


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sequences of at most 2048 tokens: one row per piece of a document."""
    return packing.pack_documents(docs, tokenizer_file(WORD_VOCABULARY))


STAGES = [("quality", keep_good), ("exact_dedup", drop_copies), ("near_dedup", drop_near_copies), ("packing", pack)]

#: The classifier is learned, so SQL can't give run()'s rows; tests compare with a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages in order, each stored and read again."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = stage_table(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
