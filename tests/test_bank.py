"""Learners of several models at once, and what they learn from, against plain ways."""

import re

import numpy as np

from blockspectrum.baselines import coders
from blockspectrum.functions import kernel
from blockspectrum.learn import models
from blockspectrum.sources import raster
from blockspectrum.workloads import training

D = "/root/testdata/sf0.001"


def test_models_step_together_as_they_do_alone():
    rng = np.random.default_rng(2)
    for loss, out, t in (("softmax", 3, rng.integers(0, 3, (1, 9))), ("logistic", 1, rng.random((1, 9)) > 0.5), ("mse", 5, rng.normal(size=(4, 9, 5)))):
        bank = models.NetBank(4, [5, 6, out], loss, 9, 0.01)
        a = rng.normal(size=(4, 9, 5))
        alone = bank.state.copy()
        for _ in range(3):
            lost = bank.step(bank.state, a, t)
            for r in range(4):
                one = bank.step(alone[r], a[r], t[r % len(t)])
                assert abs(one - lost[r]) < 1e-9
        assert np.allclose(alone, bank.state, atol=1e-12)


def test_sums_gathered_or_shuffled_are_the_same(spark, monkeypatch):
    def parts(batches):
        for b in batches:
            if len(b):
                yield kernel.pa.RecordBatch.from_arrays([kernel.pa.array([np.array([len(b), 1.0]).tobytes()], kernel.pa.binary())], ["v"])

    df = spark.range(100, numPartitions=7).mapInArrow(parts, "v binary")
    assert models.added(df, 2).tolist() == [100, 7]
    monkeypatch.setattr(models, "MOST_GATHERED", 2 * 16)
    assert models.added(df, 2).tolist() == [100, 7]


def test_fixed_rate_cut_is_the_round_trip_of_its_bits():
    rng = np.random.default_rng(3)
    for scale in (1e-6, 1.0, 1e5):
        x = np.concatenate([rng.normal(size=(50, 16)) * scale, np.zeros((2, 16)), rng.integers(0, 3, (50, 16)) * scale])
        for bits in (12, 13, 32, 72, 200, 392, 700):
            assert (coders.fixed_rate_cut(x, bits) == coders.fixed_rate_decode(coders.fixed_rate_encode(x, bits), bits)).all()


def test_histograms_of_texts_are_those_of_their_rasters(spark):
    runs = training.runs_of(training.GRID)
    got = training.histograms(raster.table(spark, D, "documents"), runs).toArrow()
    want = []
    for r in raster.text_rasters(spark, D).filter("lang IN ('de', 'en', 'es', 'fr')").collect():
        cells = kernel.blocks_of(np.array(r.pixels).reshape(1, 32, 32), 8)
        row = [np.bincount(np.digitize(training.degrade(cells, *k).ravel(), training.EDGES), minlength=16) / 64 for k in runs]
        want.append((training.LANGS.index(r.lang), r.sample_id // raster.PARTS % 5 == 0, tuple(np.concatenate(row))))
    x = kernel.unpacked(got.column("x").combine_chunks())
    assert sorted(want) == sorted(zip(got.column("y").to_pylist(), got.column("test").to_pylist(), (tuple(v) for v in x.astype(float).tolist())))


def test_pixels_around_are_those_of_a_padded_block():
    a = np.random.default_rng(4).integers(1, 120, (3, 64)).astype(float)
    real = np.flatnonzero(np.arange(3 * 64) % 5 > 0)
    p = np.pad(a.reshape(-1, 8, 8), ((0, 0), (1, 1), (1, 1)), mode="edge").astype(np.float32) / np.float32(128) - np.float32(0.5)
    want = np.stack([p[:, k // 3 : k // 3 + 8, k % 3 : k % 3 + 8].reshape(3, 64).T.ravel()[real] for k in range(9)], axis=1)
    assert (training._around(a, real)[:, :9] == want).all()


def test_tags_are_those_of_the_whole_page(spark):
    texts = ["<p>a</p>", "x > y <b>", "a < b", "", ">", "<a\n<b>c>", "<" + "a" * 700 + ">" + "b" * 300, "é<ü>" * 200, "." * 65500 + "<" + "a" * 100 + ">.", "<i>" + "z" * ((1 << 20) + 9) + "</i" + "z" * 80 + ">"]
    pages = spark.createDataFrame([(t, 0, False) for t in texts], "text string, y int, test boolean").coalesce(1)
    got = training.tagged(pages).toArrow()
    inside = [[m.start() <= k < m.end() for m in re.finditer("<[^>]*>", t) for k in range(m.start(), m.end())] for t in texts]
    assert [int(training.tag_mask(raster.code_planes(t, 64).ravel()).sum()) for t in texts] == [len(x) for x in inside]
    want = []
    for t in texts:
        n = -(-len(t) // 65536) * 65536
        cells, y = np.zeros(n), np.full(n, -1.0)
        cells[: len(t)], y[: len(t)] = [ord(c) for c in t], 0
        for m in re.finditer("<[^>]*>", t):
            y[m.start() : m.end()] = 1
        cells, y = (kernel.blocks_of(a.reshape(-1, 256, 256), 8) for a in (cells, y))
        want += [(tuple(a), tuple(b)) for a, b in zip(cells.tolist(), y.tolist()) if any(a)]
    x = kernel.unpacked(got.column("x").combine_chunks()).astype(float).tolist()
    y = kernel.unpacked(got.column("y").combine_chunks(), np.int8).astype(float).tolist()
    assert sorted(want) == sorted((tuple(a), tuple(b)) for a, b in zip(x, y))


def test_blocks_under_every_run_are_what_the_codecs_make():
    cells = np.random.default_rng(5).integers(0, 120_000, (40, 64))
    runs = training.runs_of((*training.GRID, ("fixed_rate", (3,)), ("quantised", (50,))))
    for got, r in zip(training.under(runs)(cells.astype("<u4")), runs, strict=True):
        assert np.allclose(got, training.degrade(cells.astype(float), *r), rtol=1e-12, atol=1e-8)


def test_segmentation_keeps_about_what_its_pages_take(spark, monkeypatch, tmp_path):
    def written(df, zipped="snappy"):
        df.write.option("compression", zipped).parquet(str(tmp_path / "kept"))
        return spark.read.schema(df.schema).parquet(str(tmp_path / "kept"))

    monkeypatch.setattr(training, "written", written)
    training.segment(spark, "/root/testdata/sf0.01", epochs=0)
    chars = raster.table(spark, "/root/testdata/sf0.01", "pages").selectExpr("sum(length(html))").first()[0]
    assert sum(f.stat().st_size for f in (tmp_path / "kept").glob("*.parquet")) < chars
