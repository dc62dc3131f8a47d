"""Queries of the subpackage against their SQL, and the pipeline's stages on the smallest tables."""

import duckdb
import pytest

import corpus_pipeline
from chronoagg.llm import queries

SF = "/root/testdata/sf0.001"


@pytest.mark.parametrize("name", list(queries.SQL))
def test_against_sql(spark, name):
    con = duckdb.connect()
    for t in ("documents", "benchmark"):
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    r = con.sql(queries.SQL[name])
    cols = sorted(r.columns)
    order = [r.columns.index(c) for c in cols]
    df = queries.QUERIES[name](spark, SF)
    assert sorted(df.columns) == cols
    assert sorted(str(tuple(x[c] for c in cols)) for x in df.collect()) == sorted(str(tuple(x[i] for i in order)) for x in r.fetchall())


def test_stages(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    for k, (name, f) in enumerate(corpus_pipeline.STAGES):
        out = f(spark, docs, SF)
        if k < len(corpus_pipeline.STAGES) - 1:
            assert out.columns == docs.columns, name
            before = {(r.doc_id, r.text) for r in docs.collect()}
            assert {(r.doc_id, r.text) for r in out.collect()} <= before
            docs = out
    n = docs.count()
    rows = corpus_pipeline.run(spark, SF).collect()
    assert len(rows) == n and sorted(r.start for r in rows)[0] == 0


def test_empty_input(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet").limit(0)
    for _, f in corpus_pipeline.STAGES:
        assert f(spark, docs, SF).count() == 0
