"""Registered queries of the operators against their SQL, and the pipeline's stages against their operators."""

import os

import duckdb
import pytest

import __spark_entry__ as entry
import corpus_pipeline

D = "/root/testdata/sf0.001"
pytestmark = pytest.mark.skipif(not os.path.isdir(D), reason="no test tables")


@pytest.mark.parametrize("name", ["op1_exact_dedup", "op5_mixing"])
def test_query_equals_its_sql(spark, name):
    con = duckdb.connect()
    con.execute(f"create view documents as select * from '{D}/documents.parquet'")
    cur = con.execute(entry.oracle_sql()[name])
    cols = [c[0] for c in cur.description]
    want = sorted(map(str, cur.fetchall()))
    assert sorted(str(tuple(r)) for r in entry.queries()[name](spark, D).select(*cols).collect()) == want


def test_ten_operators_and_the_pipeline_are_registered():
    names = entry.queries()
    assert all(any(n.startswith(f"op{k}_") for n in names) for k in range(1, 11)) and "pipeline" in names


def test_stages_only_shrink_and_the_run_ends_with_tokens(spark):
    docs = spark.read.parquet(f"{D}/documents.parquet")
    cur, columns = docs, docs.columns
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, cur, D).cache()
        assert out.columns == columns
        assert out.select("doc_id").exceptAll(cur.select("doc_id")).count() == 0, name
        cur = out
    run = corpus_pipeline.run(spark, D)
    assert sorted(r["doc_id"] for r in run.collect()) == sorted(r["doc_id"] for r in cur.collect())
    assert run.where("not round_trip").count() == 0
