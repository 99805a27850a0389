import numpy as np
import pytest
from pyspark.sql import functions as F

from blockspectrum.baselines import coders, quantised
from blockspectrum.functions import basis as B
from blockspectrum.functions import kernel
from blockspectrum.functions.spec import CodecSpec
from blockspectrum.operators import codec
from blockspectrum.plans import cost, planner
from blockspectrum.sources import raster, store

SF = "/root/testdata/sf0.01"
RNG = np.random.default_rng(0)
# Reconstruction errors of the vector tiles by kept coefficients an axis: corner, triangle.
GOLDEN = {
    1: (0.0154171950, 0.0154171950), 2: (0.0146485680, 0.0149086657), 3: (0.0134377837, 0.0141588472), 4: (0.0117090161, 0.0131771425),
    5: (0.0094964764, 0.0119347545), 6: (0.0068525996, 0.0104842065), 7: (0.0036717098, 0.0087616452), 8: (0.0, 0.0067772103),
}


def test_basis_is_orthonormal_and_equals_the_double_sum():
    for n in (4, 8, 16):
        t = B.basis(n)
        assert np.abs(t @ t.T - np.eye(n)).max() < 1e-12
        a = RNG.random((n, n))
        assert np.abs(B.transform_pointwise(a) - t @ a @ t.T).max() < 1e-12
    lift = B.basis(4, "lift4")
    assert np.abs(lift @ lift.T - np.eye(4)).max() < 1e-12


def test_selector_and_orders():
    m = B.selector(24, 5)
    assert m.shape == (15, 24) and (m.sum(axis=1) == 1).all() and {int(c) % 8 for c in m.argmax(axis=1)} == {0, 1, 2, 3, 4}
    assert sorted(B.zigzag_index()) == list(range(64)) and B.zigzag_index()[:6] == (0, 1, 8, 16, 9, 2)
    assert len(B.triangle_index(5)) * 9 == 135
    assert sorted(k for s in range(1, 9) for k in B.shell_index(s)) == list(range(64))


@pytest.mark.parametrize("keep", range(1, 9))
@pytest.mark.parametrize("shape", ["corner", "triangle"])
def test_codec_invariants(keep, shape):
    spec = CodecSpec(keep=keep, shape=shape)
    a, b = RNG.normal(size=(2, 20, 64))
    kept = kernel.encode(a, spec)
    assert kept.shape[1] == spec.arity and abs(spec.ratio - 64 / spec.arity) < 1e-12
    back = kernel.decode(kept, spec)
    assert np.allclose(kernel.project(a, spec), back) and np.allclose(kernel.project(back, spec), back)  # a projection
    assert np.allclose(kernel.encode(a + b, spec), kept + kernel.encode(b, spec))  # linear
    full = kernel.encode(a, CodecSpec(keep=8))
    assert np.isclose(((a - back) ** 2).sum(), (full**2).sum() - (kept**2).sum())  # errors are dropped energy
    assert np.allclose(kernel.project(np.full((1, 64), 3.5), spec), 3.5)
    if keep == 8 and shape == "corner":
        assert np.allclose(back, a)


def test_dense_blocks_and_subtiles_agree():
    p = RNG.normal(size=(3, 32, 32))
    spec = CodecSpec(keep=5, engine="dense")
    dense = kernel.dense_decode(kernel.dense_encode(p, spec), 32, 32, spec)
    blocks = kernel.planes_of(kernel.project(kernel.blocks_of(p, 8), CodecSpec(keep=5)), 32, 32, 8)
    assert np.allclose(dense, blocks)
    for s in (2, 4):
        split = CodecSpec(keep=5, engine="dense", splits=s)
        assert np.allclose(kernel.dense_decode(kernel.dense_encode(p, split), 32, 32, split), dense)


def test_specs_refuse_what_cannot_be():
    for bad in ({"keep": 0}, {"keep": 9}, {"shape": "disc"}, {"basis": "lift4"}, {"splits": 0}):
        with pytest.raises(ValueError):
            CodecSpec(**bad)
    with pytest.raises(ValueError):
        CodecSpec(splits=3).side(32)
    assert CodecSpec(edge="crop").side(30) == 24 and CodecSpec(edge="pad_zero").side(30) == 32


def test_costs():
    assert [int(cost.flops_compress(32, k)) for k in (2, 4, 7)] == [20160, 48384, 105840]
    assert [int(cost.flops_decompress(512, k)) for k in (2, 4, 7)] == [83558400, 200933376, 439910400]
    assert all(cost.flops_decompress(n, k) < cost.flops_compress(n, k) for n in (32, 512) for k in range(2, 8))
    assert 362 * 362 * 4 <= 0.5 * 2**20 < 363 * 363 * 4


def test_golden_errors(spark):
    x = raster.vector_tiles(spark, SF).drop("label")
    for at, triangle in ((0, False), (1, True)):
        got = {r.cf: r.mse for r in planner.sweep(x, triangle=triangle).groupBy("cf").agg((F.sum("sq_error") / F.count("*") / 64).alias("mse")).collect()}
        for k, v in GOLDEN.items():
            assert abs(got[k] - v[at]) < 1e-9


def test_fixed_rate_keeps_its_budget_and_gets_better_with_it():
    a = RNG.normal(size=(50, 16)) * 10.0 ** RNG.integers(-5, 6, (50, 1))
    a[0] = 0
    last = np.inf
    for bits in (32, 72, 128, 200, 392):
        coded = coders.fixed_rate_encode(a, bits)
        assert {len(c) for c in coded} == {-(-bits // 8)}
        error = (np.abs(coders.fixed_rate_decode(coded, bits) - a).max(axis=1) / np.maximum(np.abs(a).max(axis=1), 1e-300)).mean()
        assert error < last
        last = error
    assert last < 1e-5


def test_error_bounded_coder_obeys_its_bound_and_decodes():
    p = RNG.normal(size=(4, 8, 8)).cumsum(axis=2) * 50
    p[0, 3, 3] = 1e12
    for eps in (0.01, 1.0):
        codes, seen = coders.error_bounded_encode(p, eps)
        assert np.abs(seen - p).max() <= eps
        assert np.array_equal(coders.error_bounded_decode(codes, p, eps), seen)


def test_entropy_coding_round_trip(spark):
    x = raster.vector_tiles(spark, SF).withColumn("cells", F.transform("cells", lambda v: (v + 0.5) * 255)).select("sample_id", "cells")
    lv = quantised.quantised_dct(x, 40).withColumn("z", quantised.zigzag("levels"))
    coded = lv.withColumn("symbols", quantised.run_length("z"))
    assert coded.filter(quantised.run_length_decoded("symbols") != F.col("z")).count() == 0
    book = quantised.huffman_book(coded)
    assert sum(2.0 ** -len(c) for c in book.values()) <= 1 and all(not b.startswith(a) for a in list(book.values())[:20] for b in book.values() if a != b)
    bits = quantised.huffman_bits(coded.select("sample_id", "symbols"), book).agg(F.sum("bits")).first()[0]
    e = quantised.entropy_bits(coded).first()
    assert e.entropy <= bits / e.symbols < e.entropy + 1


def test_edges_and_odd_pixels(spark):
    p = spark.createDataFrame([(1, 0, 10, 9, [float(i) for i in range(90)])], "sample_id long, channel int, h int, w int, pixels array<double>")
    with pytest.raises(Exception, match="no multiple of 8"):
        codec.to_blocks(p).collect()
    for rule, n in (("pad_zero", 4), ("pad_edge", 4), ("crop", 1)):
        assert codec.to_blocks(p, CodecSpec(edge=rule)).count() == n
    empty = p.limit(0)
    assert codec.roundtrip(empty, CodecSpec(edge="pad_zero")).count() == 0 and codec.compress(empty, CodecSpec()).count() == 0


def test_stored_shells_prune_columns(spark, tmp_path):
    x = raster.vector_tiles(spark, SF).drop("label")
    store.write_shells(x, str(tmp_path))
    kept = store.read_kept(spark, str(tmp_path), 2)
    plan = kept._jdf.queryExecution().executedPlan().toString()
    assert "shell1" in plan and "shell2" not in plan
    a = {r.sample_id: r.kept for r in kept.collect()}
    b = {r.sample_id: r.kept for r in codec.compress(x, CodecSpec(keep=2)).collect()}
    assert all(np.allclose(a[k], b[k]) for k in b)


def test_coding_is_narrow(spark):
    x = codec.decompress(codec.compress(raster.vector_tiles(spark, SF), CodecSpec(keep=3)), CodecSpec(keep=3))
    plan = x._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan and plan.count("MapInArrow") == 2
    assert "label" not in codec.compress(raster.vector_tiles(spark, SF).drop("label"), CodecSpec()).select("kept")._jdf.queryExecution().executedPlan().toString()


def test_container_files_appear_on_commit(spark, tmp_path):
    import os

    from blockspectrum.sources import store

    spark.dataSource.register(store.BlockSpectrumSource)
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    rows = [(i, 0, 0, 0, [float(i + k) for k in range(64)]) for i in range(50)]
    df = spark.createDataFrame(rows, "sample_id long, channel int, by int, bx int, kept array<double>").repartition(3)
    at = str(tmp_path / "box")
    df.write.format("blockspectrum").option("path", at).mode("append").save()
    assert all(f.endswith(".parquet") for f in os.listdir(at))
    got = spark.read.format("blockspectrum").option("path", at).option("keep", 8).load().collect()
    assert sorted((r.sample_id, r.kept) for r in got) == [(i, k) for i, *_, k in rows]
    writer = store._Writer({"path": at})
    message = writer.write([{"sample_id": 99, "channel": 0, "by": 0, "bx": 0, "kept": [0.0] * 64}])
    assert len([f for f in os.listdir(at) if f.endswith(".writing")]) == 1
    writer.abort([message, None])
    assert not [f for f in os.listdir(at) if f.endswith(".writing")]


def test_packed_planes_and_blocks_are_those_of_arrays(spark):
    def told(df, column):
        t = df.toArrow().combine_chunks()
        keys = list(zip(*[t.column(c).to_pylist() for c in t.column_names if c != column]))
        return dict(zip(keys, kernel.matrix_of(t.column(column).combine_chunks()).tolist(), strict=True))

    d = "/root/testdata/sf0.001"
    plain, packed = raster.text_rasters(spark, d), raster.text_rasters(spark, d, packed=True)
    assert told(plain, "pixels") == told(packed, "pixels")
    plain, packed = codec.to_blocks(plain.drop("lang")), codec.to_blocks(packed.drop("lang"))
    assert packed.schema["cells"].dataType.simpleString() == "string" and told(plain, "cells") == told(packed, "cells")
    spec = CodecSpec(keep=3)
    want, got = told(codec.roundtrip(plain, spec), "cells"), codec.roundtrip(packed, spec)
    assert got.schema["cells"].dataType.simpleString() == "binary" and told(got, "cells") == want
    kept = codec.compress(packed, spec)
    assert told(kept, "kept") == told(codec.compress(plain, spec), "kept")
    again = told(codec.decompress(kept, spec), "cells")
    assert again.keys() == want.keys() and all(abs(a - b) < 1e-6 for k in want for a, b in zip(again[k], want[k], strict=True))


def test_code_points_kept_as_text_come_back():
    m = np.random.default_rng(6).choice([0, 9, 60, 0x7F, 0x80, 0x7FF, 0x800, 0xFFFF, 0x10000, 0x10FFFF], (50, 64))
    for x in (m, m[:, :3], m % 0x80, m[:0]):
        got = kernel.texts_of(x)
        got.validate(full=True)
        assert got.to_pylist() == ["".join(map(chr, row)) for row in x.tolist()]
        assert not len(x) or (kernel.unpacked(got) == x).all() and (kernel.unpacked(got[7:9]) == x[7:9]).all()
