import duckdb
import pytest

from blockspectrum.workloads import ORACLE, QUERIES

D = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def twin():
    con = duckdb.connect()
    for t in ("events", "embeddings", "lineitem"):
        con.execute(f"create view {t} as select * from '{D}/{t}.parquet'")

    def rows(name, columns):
        return sorted(con.execute(f"select {', '.join(columns)} from ({ORACLE[name]})").fetchall())

    return rows


def test_state_drops_rows_of_closed_windows_only(spark, twin):
    columns = ["event_type", "arrived", "counted", "dropped"]
    rows = sorted(tuple(r) for r in QUERIES["stream_late_rows"](spark, D).select(*columns).collect())
    assert rows == twin("stream_late_rows", columns)
    assert all(0 < dropped < arrived for _, arrived, _, dropped in rows)


@pytest.mark.parametrize(("name", "columns"), [("lift_transform", ["cf", "mse"]), ("jpegish_nonzero_heatmap", ["channel", "quality", "i", "j", "share"])])
def test_transforms_equal_their_twins(spark, twin, name, columns):
    rows = sorted(tuple(r) for r in QUERIES[name](spark, D).select(*columns).collect())
    other = twin(name, columns)
    assert [r[:-1] for r in rows] == [r[:-1] for r in other]
    assert max(abs(a[-1] - b[-1]) for a, b in zip(rows, other)) < 1e-6
