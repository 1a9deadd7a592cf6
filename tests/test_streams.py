"""Streams over tables that are folders of files."""

import pytest

duckdb = pytest.importorskip("duckdb")
from seqphrase import catalog  # noqa: E402


@pytest.mark.parametrize("files", [1, 3])
def test_unknown_words_of_a_folder(spark, sf_dir, tmp_path, files):
    spark.read.parquet(f"{sf_dir}/documents.parquet").limit(40).repartition(files).write.parquet(f"{tmp_path}/documents.parquet")
    con = duckdb.connect()
    con.execute(f"CREATE VIEW documents AS SELECT * FROM '{tmp_path}/documents.parquet/*.parquet'")
    rows = catalog.QUERIES["stream_oov"](spark, f"file://{tmp_path}").collect()
    assert len(rows) > 30
    assert sorted((r["doc_id"], r["tokens"], r["oov"]) for r in rows) == sorted(con.sql(catalog.ORACLES["stream_oov"]).fetchall())
