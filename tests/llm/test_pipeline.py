"""The corpus pipeline and the queries on small tables against brute force."""

import random

import pytest

pytest.importorskip("seqphrase._tokenizer_assets")
import corpus_pipeline  # noqa: E402
from seqphrase.llm import quality, queries  # noqa: E402
from tests.llm.test_text_operators import components_by_hand  # noqa: E402


@pytest.fixture(scope="module")
def small(spark, tmp_path_factory):
    """documents with junk, exact copies, near copies, nulls and a long text; and labels of some."""
    rng = random.Random(12)
    words = ["".join(rng.choice("abcdefghijk") for _ in range(rng.randint(2, 7))) for _ in range(400)]
    texts = []
    for i in range(160):
        base = [rng.choice(words) for _ in range(rng.randint(20, 150))]
        texts.append(" ".join(base) if i % 4 else " ".join(w.upper() + "!! $$$" for w in base))
        if i % 7 == 1:
            texts += [texts[-1].upper().lower(), " ".join(base[:-1] + ["changed"])]
    texts += [None, "", "lorem ipsum " * 4000]
    folder = tmp_path_factory.mktemp("tables")
    docs = [(i, t, "en", f"src{i % 3}", len(t or "")) for i, t in enumerate(texts)]
    spark.createDataFrame(docs, "doc_id bigint, text string, lang string, source string, n_chars bigint").repartition(3).write.parquet(f"{folder}/documents.parquet")
    labels = [(i, 0 if "$$$" in (t or "") else 1, 0) for i, t in enumerate(texts) if i % 2 and t]
    spark.createDataFrame(labels, "doc_id bigint, quality int, toxic int").write.parquet(f"{folder}/labels.parquet")
    return f"file://{folder}", dict(enumerate(texts))


def test_pipeline_equals_brute_force(spark, small):
    sf_dir, texts = small
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    stages = dict(corpus_pipeline.STAGES)
    assert list(stages) == ["quality", "exact_dedup", "near_dedup", "packing"]
    good = stages["quality"](spark, docs, sf_dir)
    assert good.columns == docs.columns
    kept = {r["doc_id"] for r in good.select("doc_id").collect()}
    assert not any("$$$" in (texts[i] or "") for i in kept)
    assert {i for i, t in texts.items() if t and "$$$" not in t and len(t.split()) < 2000} <= kept

    once: dict = {}
    for i in sorted(kept):
        once[(texts[i] or "").encode().lower()] = i
    distinct = stages["exact_dedup"](spark, good, sf_dir)
    assert distinct.columns == docs.columns and {r["doc_id"] for r in distinct.select("doc_id").collect()} == set(once.values())

    order = sorted(once.values())
    groups = components_by_hand([texts[i] for i in order])
    first = {order[k - 1] for k, (_, root) in groups.items() if k == root}
    apart = stages["near_dedup"](spark, distinct, sf_dir)
    assert apart.columns == docs.columns and {r["doc_id"] for r in apart.select("doc_id").collect()} == first

    pieces = stages["packing"](spark, apart, sf_dir).collect()
    assert {r["doc_id"] for r in pieces} == first
    whole = corpus_pipeline.run(spark, sf_dir)
    key = lambda r: (r["doc_id"], r["piece"], r["length"], r["ids_crc32"])
    assert sorted(map(key, whole.collect())) == sorted(map(key, pieces))


def test_stages_take_empty_tables(spark, small):
    sf_dir, _ = small
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").limit(0)
    for name, stage in corpus_pipeline.STAGES:
        assert stage(spark, docs, sf_dir).count() == 0, name


def test_dedup_stages_keep_one_row_of_each_text_whatever_the_ids(spark, small):
    sf_dir, _ = small
    rng = random.Random(5)
    word = lambda: "".join(rng.choice("abcdefghijk") for _ in range(6))
    a, b, c, d, e = (" ".join(word() for _ in range(60)) for _ in range(5))
    kind = "doc_id bigint, text string, lang string, source string, n_chars bigint"
    rows = [
        (1, a, "en", "s", 1), (None, a.upper(), "en", "s", 1), (None, b, "en", "s", 1), (None, b, None, "s", 1),  # null ids: one copy, one clean text twice
        (7, a, "en", "s", 1), (7, c, "en", "s", 1),  # an id with two texts, one of them a copy of 1's
        (8, d, "en", "s", 1), (8, d, "en", "s", 1), (-9, d, "en", "s", 1), (9, e, "en", "s", 1), (9, e, "de", "s", 1),  # repeated rows
    ]
    stages = dict(corpus_pipeline.STAGES)
    show = lambda df: sorted(((r["doc_id"], r["text"].lower()) for r in df.collect()), key=repr)
    got = stages["exact_dedup"](spark, spark.createDataFrame(rows, kind).repartition(3), sf_dir)
    assert show(got) == sorted([(7, a), (None, b), (7, c), (8, d), (9, e)], key=repr)
    near = [(i, t if k % 2 else t + " more", *rest) for k, (i, t, *rest) in enumerate(rows)]
    for given in (rows, near):
        got = stages["near_dedup"](spark, spark.createDataFrame(given, kind).repartition(3), sf_dir)
        assert [(i, t.removesuffix(" more")) for i, t in show(got)] == sorted([(1, a), (None, b), (7, c), (-9, d), (9, e)], key=repr)


def test_quality_query_columns(spark, small):
    sf_dir, texts = small
    rows = queries.op7_quality_attention(spark, sf_dir).collect()
    assert len(rows) == len(texts) and all(0 <= r["score"] <= 1 and r["predicted"] == int(r["score"] >= 0.7) for r in rows)
    assert isinstance(quality.train(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/labels.parquet").limit(0)), quality.ConstantModel)
