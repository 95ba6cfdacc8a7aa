"""A sample of the registered queries against their SQL on the smallest tables."""

import os

import duckdb
import pytest

import __spark_entry__ as entry

D = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SAMPLE = ["basket_edges", "proximity_changes", "shipping_intervals", "sig_last_hop_d3", "cand_cover_sparse", "cand_witness", "watch_all_ticks", "path_index_filter", "frag3_filter", "coinflip_dense", "report_cube", "word_exact"]

pytestmark = pytest.mark.skipif(not os.path.isdir(D), reason="no test tables")


@pytest.mark.parametrize("name", SAMPLE)
def test_query_equals_its_sql(spark, name):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{D}/{t}.parquet'")
    cur = con.execute(entry.oracle_sql()[name])
    cols = [c[0] for c in cur.description]
    want = sorted(map(str, cur.fetchall()))
    df = entry.queries()[name](spark, D)
    assert sorted(df.columns) == sorted(cols)
    assert sorted(str(tuple(r)) for r in df.select(*cols).collect()) == want


def test_entry_and_names(spark):
    assert entry.entry(spark).columns == ["stream_id", "t", "pattern_id"]
    assert set(entry.oracle_sql()) <= set(entry.queries())
