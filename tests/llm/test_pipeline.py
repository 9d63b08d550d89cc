"""The pipeline against its stages' operators, and the queries with SQL."""

import os

import duckdb
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from nnfactor.llm import registry


def test_pipeline_stages(spark, sf, documents):
    docs, sizes = documents, {}
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, docs, sf)
        assert out.columns == documents.columns
        docs = spark.createDataFrame(out.toPandas(), documents.schema)
        sizes[name] = docs.count()
    last = corpus_pipeline.STAGES[-1][1](spark, docs, sf)
    assert last.count() == sizes["mixing sources to target weights"]
    assert sizes["language ID"] >= sizes["quality rules"] >= sizes["MinHash near-dedup"] > 0
    run = corpus_pipeline.run(spark, sf)
    key = ["doc_id", "n_tokens", "ids_sha256"]
    assert sorted(map(tuple, run.select(*key).collect())) == sorted(map(tuple, last.select(*key).collect()))
    assert run.where(F.col("doc_id").isNull()).count() == 0


def test_pipeline_on_odd_rows(spark, sf, documents, odd):
    rows = [(None if i == 3 else i, t, None if i % 2 else "en", None if i % 3 else "s", None) for i, t in enumerate(odd)]
    docs = spark.createDataFrame(rows, documents.schema)
    for name, stage in corpus_pipeline.STAGES:
        docs = stage(spark, docs, sf)
        assert docs.count() >= 0, name
    empty = spark.createDataFrame([], documents.schema)
    for _, stage in corpus_pipeline.STAGES:
        empty = stage(spark, empty, sf)
    assert empty.count() == 0


@pytest.mark.parametrize("name", sorted(registry.ORACLE_SQL))
def test_query_equals_sql(spark, sf, name):
    duck = duckdb.connect()
    for t in ("documents", "pages", "conversations"):
        p = f"{sf}/{t}.parquet"
        duck.execute(f"create view {t} as select * from '{p}{'/*.parquet' if os.path.isdir(p) else ''}'")
    found = duck.execute(registry.ORACLE_SQL[name])
    names = sorted(d[0] for d in found.description)
    order = [[d[0] for d in found.description].index(n) for n in names]
    want = sorted((tuple(r[i] for i in order) for r in found.fetchall()), key=str)
    df = registry.QUERIES[name](spark, sf)
    assert sorted(df.columns) == names
    assert sorted((tuple(r[n] for n in names) for r in df.collect()), key=str) == want
