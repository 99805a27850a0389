"""The SQL engine: compiled arithmetic that stays as long as it is written, whatever is put on top of it."""

import pytest
from pyspark.sql import functions as F

from blockspectrum.functions.spec import CodecSpec
from blockspectrum.operators import codec
from blockspectrum.sources import raster
from blockspectrum.workloads import timing

D = "/root/testdata/sf0.001"


def _tiles(spark):
    return raster.vector_tiles(spark, D).drop("label")


def _plan(df):
    return df._jdf.queryExecution().optimizedPlan().toString()


@pytest.mark.parametrize("shape", ["corner", "triangle"])
@pytest.mark.parametrize("keep", [1, 3, 7])
def test_sql_engine_gives_what_the_arrow_engine_gives(spark, keep, shape):
    sql, arrow = (CodecSpec(keep=keep, shape=shape, engine=e) for e in ("sql", "arrow"))
    kept = [{r.sample_id: r.kept for r in codec.compress(_tiles(spark), s).collect()} for s in (sql, arrow)]
    cells = [{r.sample_id: r.cells for r in codec.roundtrip(_tiles(spark), s).collect()} for s in (sql, arrow)]
    for a, b in (kept, cells):
        assert a.keys() == b.keys() and all(abs(x - y) < 1e-12 for k in a for x, y in zip(a[k], b[k], strict=True))


def test_sums_are_not_repeated_in_plans(spark):
    """Decoding takes keep * (8 * keep + 64) products, not 64 * keep^2; a filter that an explode infers doesn't take them below."""
    spec = CodecSpec(keep=7, engine="sql")
    kept = codec.compress(_tiles(spark), CodecSpec(keep=7))
    assert _plan(codec.decompress(kept, spec)).count(" * ") <= 7 * (8 * 7 + 64)
    x = codec.roundtrip(_tiles(spark), spec)
    assert _plan(x.select("sample_id", F.posexplode("cells"))).count(" * ") == _plan(x).count(" * ")


def test_sql_engine_keeps_other_columns_and_nulls(spark):
    rows = [(1, 0.5, [1.0, 2.0, None, 4.0]), (2, 1.5, None), (3, 2.5, [1.5, -2.0, 3.0, 4.0])]
    df = spark.createDataFrame(rows, "a0 long, `b.0` double, kept array<double>")
    spec = CodecSpec(keep=2, engine="sql")
    got = {r.a0: r for r in codec.decompress(df, spec).collect()}
    assert {k: r["b.0"] for k, r in got.items()} == {1: 0.5, 2: 1.5, 3: 2.5}
    assert got[1].cells == got[2].cells == [None] * 64
    (want,) = codec.decompress(df.filter("a0 = 3").select("kept"), CodecSpec(keep=2)).collect()
    assert all(abs(x - y) < 1e-12 for x, y in zip(got[3].cells, want.cells, strict=True))


def test_a_sweep_packs_once_for_block_engines(spark):
    a, b = (timing.packed_input(spark, D, 32, 2, CodecSpec(keep=2, engine=e)) for e in ("arrow", "sql"))
    assert a is b
    rows = [timing.codec_rows(spark, D, "t", [(32, 2)], (2, 3), "decompress", e, runs=1) for e in ("arrow", "sql", "dense")]
    assert [(r[2], r[3], r[6]) for t in rows for r in t] == [(e, 32, k) for e in ("arrow", "sql", "dense") for k in (2, 3)]
    assert all(r[9] > 0 for t in rows for r in t)
