import pytest

import __spark_entry__ as entry


def test_entry_runs(spark):
    assert entry.entry(spark).count() == 10


def test_oracles_have_queries():
    assert set(entry.oracle_sql()) <= set(entry.queries()) and len(entry.queries()) > 120


@pytest.mark.parametrize("name", ["dct_pointwise_tiles", "triangle_decompress", "join_asof_tile", "stream_stateful_tiles", "edge_pad_edge", "win_running_sum"])
def test_twins(spark, name):
    import duckdb

    d = "/root/testdata/sf0.001"
    con = duckdb.connect()
    for t in ("embeddings", "events", "part"):
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{d}/{t}.parquet'")
    want = con.sql(entry.oracle_sql()[name])
    got = entry.queries()[name](spark, d).select(*want.columns).collect()
    key = lambda r: [str(v) for v in r]
    assert sorted(map(key, got)) == sorted(map(key, want.fetchall()))
