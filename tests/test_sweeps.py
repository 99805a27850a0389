from blockspectrum.workloads import timing

ALL = (2, 3, 4, 5, 6, 7)


def test_sweeps_ask_for_every_ratio_size_and_sample(monkeypatch):
    asked = []
    monkeypatch.setattr(timing, "rows_of", lambda spark, rows: rows)

    def codec_rows(spark, d, bench, sizes, keeps=(), direction="both", engine="arrow", splits=(1,), **_):
        asked.append((engine, direction, sizes, tuple(sorted(keeps)), splits))
        return []

    monkeypatch.setattr(timing, "codec_rows", codec_rows)
    sides = [(n, 100) for n in (32, 64, 128, 256, 512)]
    batches = [(64, n) for n in (10, 50, 100, 500, 1000, 2000, 5000)]
    for run, want in (
        (timing.bench_res_compress, [("arrow", "compress", sides, ALL, (1,))]),
        (timing.bench_res_decompress, [("arrow", "decompress", sides, ALL, (1,))]),
        (timing.bench_bd_compress, [("arrow", "compress", batches, ALL, (1,))]),
        (timing.bench_bd_decompress, [("arrow", "decompress", batches, ALL, (1,))]),
        (timing.bench_engines, [(e, "decompress", sides, ALL, (1,)) for e in ("arrow", "sql", "dense")]),
        (timing.bench_serial, [("dense", "decompress", [(512, 100)], ALL, (1, 2)), ("dense", "decompress", [(256, 100)], ALL, (1,))]),
    ):
        asked.clear()
        run(None, "")
        assert asked == want
