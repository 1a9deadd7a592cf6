"""Queries ``opN_*``: each applies one operator to its whole table and shapes the columns of its contract."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from seqphrase.llm import bpe, covertree, dedup, gru_lm, htmltext, jaccard, licenses, packing, quality, warczip
from seqphrase.llm.common import crc32_of_id

BYTE_VOCABULARY, WORD_VOCABULARY = "byte_bpe_50k.json", "word_bpe_49k.json"


def tokenizer_file(name: str) -> str:
    from seqphrase import _tokenizer_assets

    return _tokenizer_assets.path(name)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_gru_language_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    held_out = crc32_of_id("doc_id") % 7 == 2
    counts, lexicon, model = gru_lm.build(docs, ~held_out)
    scored = gru_lm.score(docs, counts, lexicon, model)
    return scored.select("doc_id", held_out.alias("held_out"), "n_tokens", "n_known", "train_tokens", "base_score", "score")


def op2_html_consensus(spark: SparkSession, sf_dir: str) -> DataFrame:
    return htmltext.extract(table(spark, sf_dir, "pages"))


def op3_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard.near_duplicates(table(spark, sf_dir, "documents"), words=5, percent=80)


OP3_SQL = r"""
WITH RECURSIVE words AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
sets AS (SELECT DISTINCT doc_id, unnest(CASE WHEN len(w) >= 5 THEN list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' ')) WHEN len(w) > 0 THEN [array_to_string(w, ' ')] END) AS s FROM words),
sizes AS (SELECT doc_id, count(*) AS n FROM sets GROUP BY doc_id),
shared AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS c FROM sets a JOIN sets b ON a.s = b.s AND a.doc_id < b.doc_id GROUP BY ALL),
links AS (SELECT a, b FROM shared JOIN sizes x ON x.doc_id = a JOIN sizes y ON y.doc_id = b WHERE 100 * c >= 80 * (x.n + y.n - c)),
edges AS (SELECT a, b FROM links UNION ALL SELECT b, a FROM links),
reach AS (SELECT a, b FROM edges UNION SELECT r.a, e.b FROM reach r JOIN edges e ON r.b = e.a)
SELECT w.doc_id, coalesce(n, 0) AS n_shingles, least(w.doc_id, coalesce(low, w.doc_id)) AS component_id
FROM words w LEFT JOIN sizes n USING (doc_id) LEFT JOIN (SELECT a AS doc_id, min(b) AS low FROM reach GROUP BY a) m USING (doc_id)
"""


def op4_bpe_encoding(spark: SparkSession, sf_dir: str, vocab_path: str | None = None) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    coded = bpe.encode(docs, vocab_path or tokenizer_file(BYTE_VOCABULARY), with_decoded=True)
    return coded.select("doc_id", "n_tokens", F.sha2("ids", 256).alias("ids_sha256"), F.sha2(F.col("decoded").cast("binary"), 256).alias("decoded_sha256"))


def op5_warc_packages(spark: SparkSession, sf_dir: str) -> DataFrame:
    back = warczip.archive_round_trip(table(spark, sf_dir, "pages"), min_bytes=100)
    return back.select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


OP5_SQL = """
SELECT page_id, octet_length(payload)::BIGINT AS payload_bytes, sha256(html) AS payload_digest,
       CASE WHEN octet_length(payload) >= 100 AND page_id <> min(page_id) OVER same THEN 'revisit' ELSE 'response' END AS record_type,
       CASE WHEN octet_length(payload) >= 100 AND page_id <> min(page_id) OVER same THEN min(page_id) OVER same END AS refers_to
FROM (SELECT page_id, coalesce(html, '') AS html, encode(coalesce(html, '')) AS payload FROM pages)
WINDOW same AS (PARTITION BY html)
"""


def op6_best_fit_packing(spark: SparkSession, sf_dir: str, vocab_path: str | None = None) -> DataFrame:
    return packing.pack_documents(table(spark, sf_dir, "documents"), vocab_path or tokenizer_file(WORD_VOCABULARY), capacity=2048, end_id=0)


def op7_quality_attention(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    held_out = crc32_of_id("doc_id") % 4 == 2
    model = quality.train(docs, labels.where(~held_out), label_col="quality")
    scored = quality.score(docs, model, keep=["doc_id"])
    return scored.select("doc_id", held_out.alias("held_out"), "score", (F.col("score") >= 0.7).cast("int").alias("predicted"))


def op8_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return dedup.duplicate_groups(table(spark, sf_dir, "documents"))


OP8_SQL = """
SELECT doc_id, max(doc_id) OVER same AS keep_id, count(*) OVER same AS group_size,
       doc_id = max(doc_id) OVER same AS kept, sha256(norm) AS text_sha256
FROM (SELECT doc_id, translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS norm FROM documents)
WINDOW same AS (PARTITION BY norm)
"""

def op9_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    path = F.concat_ws("/", "source", "lang", F.expr("cast(doc_id div 1000 as string)"), F.concat(F.col("doc_id").cast("string"), F.lit(".txt")))
    return licenses.scan(docs.withColumn("path", path))


def op10_cover_tree_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    return covertree.top_inner_products(table(spark, sf_dir, "embeddings"), k=20, query_modulus=20, scale=64.0)


OP10_SQL = """
WITH points AS (
  SELECT vec_id, list_transform(embedding, lambda c: floor(c::DOUBLE * 64)::BIGINT) AS v FROM embeddings
  WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND len(list_filter(embedding, lambda c: c IS NULL OR NOT isfinite(c))) = 0),
scored AS (
  SELECT q.vec_id AS query_id, p.vec_id, list_sum(list_transform(list_zip(q.v, p.v), lambda x: x[1] * x[2]))::BIGINT AS score
  FROM points q JOIN points p ON q.vec_id % 20 = 0 AND p.vec_id <> q.vec_id)
SELECT query_id, rank::INTEGER AS rank, vec_id, score
FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM scored) WHERE rank <= 20
"""

QUERIES = {
    "op1_gru_language_model": op1_gru_language_model,
    "op2_html_consensus": op2_html_consensus,
    "op3_jaccard_join": op3_jaccard_join,
    "op4_bpe_encoding": op4_bpe_encoding,
    "op5_warc_packages": op5_warc_packages,
    "op6_best_fit_packing": op6_best_fit_packing,
    "op7_quality_attention": op7_quality_attention,
    "op8_exact_dedup": op8_exact_dedup,
    "op9_license_scan": op9_license_scan,
    "op10_cover_tree_search": op10_cover_tree_search,
}
ORACLES: dict[str, str] = {"op3_jaccard_join": OP3_SQL, "op5_warc_packages": OP5_SQL, "op8_exact_dedup": OP8_SQL, "op9_license_scan": licenses.SQL, "op10_cover_tree_search": OP10_SQL}
