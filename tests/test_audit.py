"""The audit where a word that is right in both writings is written as two more often."""

import pytest

duckdb = pytest.importorskip("duckdb")
from seqphrase import catalog  # noqa: E402


@pytest.fixture(scope="module")
def tipped(sf_dir, tmp_path_factory):
    """(folder, DuckDB): the smallest tables without some of the sentences that write the ambiguous pair as one word."""
    folder, con = tmp_path_factory.mktemp("tipped"), duckdb.connect()
    for t in "region nation customer part orders lineitem".split():
        rest = " WHERE NOT (l_partkey % 2 = 0 AND l_partkey < 40)" if t == "lineitem" else ""
        con.execute(f"COPY (SELECT * FROM '{sf_dir}/{t}.parquet'{rest}) TO '{folder}/{t}.parquet'")
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{folder}/{t}.parquet'")
    return str(folder), con


@pytest.mark.parametrize("name", ["repair_rate", "repaired_sentences"])
def test_ambiguous_words_stay(spark, tipped, name):
    folder, con = tipped
    df, rel = catalog.QUERIES[name](spark, folder), con.sql(catalog.ORACLES[name])
    at = [rel.columns.index(c) for c in df.columns]
    assert sorted(map(tuple, df.collect())) == sorted(tuple(r[i] for i in at) for r in rel.fetchall())
