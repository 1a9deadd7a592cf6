"""Queries on the smallest tables against DuckDB, and properties of the corpus and of models."""

import pytest

duckdb = pytest.importorskip("duckdb")
from seqphrase import catalog  # noqa: E402
from seqphrase.operators import grammar  # noqa: E402

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
CHOSEN = "scan_documents sentence_split radical_range lexicon_user cover_longest max_match_bwd encode6 iob_spans dm_rules dm_rule_counts hmm_viterbi segmentation_prf phrase_prf bracket_macro_sentence phrase_recovery align_to_given split_merge_conflicts repaired_sentences perplexity lm_rescore pairs_without_numbers extra_field_counts pos_recall_by_tag render_brackets nfc_text events_asof events_session stream_corrections".split()


def norm(v):
    return round(v, 6) if isinstance(v, float) else tuple(map(norm, v)) if isinstance(v, (list, tuple)) else v


@pytest.fixture(scope="session")
def duck(sf_dir):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf_dir}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", CHOSEN)
def test_query_equals_sql(spark, sf_dir, duck, name):
    df = catalog.QUERIES[name](spark, sf_dir)
    rel = duck.sql(catalog.ORACLES[name])
    cols = sorted(df.columns)
    assert cols == sorted(rel.columns)
    at = [rel.columns.index(c) for c in cols]
    want = sorted((tuple(norm(r[i]) for i in at) for r in rel.fetchall()), key=repr)
    assert sorted((tuple(norm(r[c]) for c in cols) for r in df.collect()), key=repr) == want


def test_every_oracle_has_a_query():
    assert set(catalog.ORACLES) <= set(catalog.QUERIES)


def test_corpus_facts(spark, sf_dir):
    rows = grammar.grammar_corpus(spark, sf_dir, check_unique=True)
    assert rows.where("seeded and frame in (1, 2)").count() == 24
    assert rows.where("raw_str <> words_str").count() == 24


@pytest.mark.parametrize("parts", [1, 3])
def test_decoding_does_not_depend_on_partitions(spark, sf_dir, parts):
    from seqphrase.operators.hmm import HMMTagger
    from pyspark.sql import functions as F

    rows = grammar.layers(grammar.grammar_corpus(spark, sf_dir)).select("sent_id", "split", F.col("words.form").alias("obs"), F.col("words.pos").alias("tags"))
    tagger = HMMTagger.fit(rows.where("split = 'train'"))
    got = tagger.decode(rows.repartition(parts)).agg(F.sum("score")).first()[0]
    assert got == tagger.decode(rows.coalesce(1)).agg(F.sum("score")).first()[0]


def test_inference_does_not_shuffle(spark, sf_dir):
    from pyspark.sql import functions as F

    from seqphrase.crf.model import CRFModel, Weights
    import numpy as np

    model = CRFModel(["a", "b"], Weights(np.arange(4), np.ones((4, 2)), np.zeros((2, 2))))
    df = spark.range(5).select(F.col("id").cast("string").alias("sent_id"), F.array(F.array(F.lit(1), F.lit(2))).alias("ids"))
    plan = model.decode(df, ["sent_id"])._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan
