"""Tables of constants are joined to given tables: they read them, and give what their SQL gives."""

import pytest

import __spark_entry__ as entry

D = "/root/testdata/sf0.001"
READ = {
    "basis_orthonormal": "embeddings", "basis_table": "embeddings", "big_basis_matrix": "events", "dataset_table": "documents", "device_table": "pages", "feasible_against_stated": "documents",
    "feasible_grid": "documents", "flops_grid": "documents", "folded_operator": "events", "join_cross_specs": "documents", "join_theta_mask": "embeddings",
}


@pytest.mark.parametrize("name", READ)
def test_constants_meet_a_given_table(spark, name):
    import duckdb

    con = duckdb.connect()
    for t in ("embeddings", "events", "part", "documents", "pages"):
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{D}/{t}.parquet'")
    sql = entry.oracle_sql()[name]
    assert READ[name] in sql
    want = con.sql(sql)
    got = entry.queries()[name](spark, D)
    assert got.columns == want.columns
    plain = lambda t: str(t).lower().replace("integer", "int").replace("varchar", "string")
    assert [t for _, t in got.dtypes] == [plain(t) for t in want.types]
    key = lambda r: [str(v) for v in r]
    assert sorted(map(key, got.collect())) == sorted(map(key, want.fetchall()))
