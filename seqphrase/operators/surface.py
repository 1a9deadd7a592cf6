"""Surface corpus: documents cut into words, numbers and marks; and relations over its tokens."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from seqphrase.functions.chars import TOKEN, tokens
from seqphrase.sources.tables import table

SENTENCE = r"[^.!?\n]*[.!?]|[^.!?\n]+"


def surface_corpus(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, lang, source, split, words: one row per document; null text has no words."""
    docs = table(spark, sf_dir, "documents")
    split = F.when(F.col("doc_id") % 10 == 0, "test").otherwise("train")
    return docs.select("doc_id", "lang", "source", split.alias("split"), tokens(F.coalesce("text", F.lit(""))).alias("words"))


def split_sentences(df: DataFrame, col: str = "text", max_len: int = 512) -> DataFrame:
    """Adds ``sent_no`` and ``words``: pieces up to . ! ? or a line break, cut after ``max_len`` tokens."""
    found = df.select("*", F.posexplode(F.regexp_extract_all(F.coalesce(F.col(col), F.lit("")), F.lit(SENTENCE), F.lit(0))).alias("__s", "__piece")).drop(col)
    worded = found.withColumn("__w", tokens(F.col("__piece"))).where(F.size("__w") > 0)
    cut = worded.select("*", F.explode(F.sequence(F.lit(0), F.floor((F.size("__w") - 1) / max_len).cast("int"))).alias("__k"))
    return cut.withColumn("words", F.slice(F.col("__w"), F.col("__k") * max_len + 1, F.lit(max_len))).withColumn("sent_no", F.col("__s").cast("bigint") * 1_000_000 + F.col("__k")).drop("__s", "__piece", "__w", "__k")


def ngrams(words: Column, n: int) -> Column:
    """Array of arrays of n adjacent words."""
    return F.when(F.size(words) >= n, F.transform(F.sequence(F.lit(0), F.size(words) - n), lambda i: F.slice(words, i + 1, n))).otherwise(F.array().cast("array<array<string>>"))


def ngram_counts(corpus: DataFrame, n: int, by: list[str] | None = None) -> DataFrame:
    """Counts of n adjacent words within a row: by..., w1..wn, cnt. Counted in the tasks before the shuffle.

    A null word is a break: no n-gram holds it, and none is made across it.
    """
    by = by or []
    rows = corpus.select(*by, F.explode_outer(ngrams(F.col("words"), n)).alias("g")).where("g is not null and not exists(g, x -> x is null)")  # outer: no inferred filter that tokenises twice
    return rows.groupBy(*by, *[F.get("g", F.lit(i)).alias(f"w{i + 1}") for i in range(n)]).agg(F.count(F.lit(1)).alias("cnt"))


#: CTE ``t`` (doc_id, lang, source, split, words) in DuckDB, and its exploded form ``w``.
T_SQL = f"""t AS (SELECT doc_id, lang, source, CASE WHEN doc_id % 10 = 0 THEN 'test' ELSE 'train' END AS split, regexp_extract_all(coalesce(text, ''), '{TOKEN}') AS words FROM documents),
w AS (SELECT doc_id, lang, source, split, unnest(words) AS w, unnest(range(len(words))) AS i FROM t),
w2 AS (SELECT *, lead(w) OVER (PARTITION BY doc_id ORDER BY i) AS w_next, lead(w, 2) OVER (PARTITION BY doc_id ORDER BY i) AS w_next2 FROM w)"""


def ranked(df: DataFrame, by: list[str], order: list, name: str = "rank") -> DataFrame:
    return df.withColumn(name, F.row_number().over(Window.partitionBy(*by).orderBy(*order)).cast("int"))
