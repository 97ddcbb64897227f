"""Queries with SQL against DuckDB, and the pipeline's rows against its stages' rules."""

import duckdb
import pytest

from starloom.llm import registry

D = "/root/testdata/sf0.001"


@pytest.mark.parametrize("name", sorted(registry.oracle_sql()))
def test_oracle(spark, name):
    con = duckdb.connect()
    for t in "documents embeddings pages benchmark labels conversations".split():
        con.execute(f"create view {t} as select * from '{D}/{t}.parquet'")
    df = registry.queries()[name](spark, D)
    cols = sorted(df.columns)
    want = sorted(map(str, con.execute(f"select {', '.join(cols)} from ({registry.oracle_sql()[name]})").fetchall()))
    assert sorted(str(tuple(r)) for r in df.select(*cols).collect()) == want


def test_pipeline(spark):
    import corpus_pipeline

    docs = spark.read.parquet(f"{D}/documents.parquet")
    out = corpus_pipeline.run(spark, D).toPandas()
    assert 0 < out.doc_id.nunique() <= docs.count()
    assert (out.groupby("doc_id").length.sum() == out.groupby("doc_id").doc_tokens.first()).all()
    assert corpus_pipeline.STAGES[0][1](spark, docs, D).columns == docs.columns
