"""Timed sweeps: codec times over resolution, batch size, engines, sub-tiles and shapes, as rows of seconds.

A point is the mean of RUNS runs; set it to 100 for the whole protocol.
"""

from __future__ import annotations

import statistics
import time
from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.spec import CodecSpec
from ..operators import codec
from ..sources import raster
from .registry import query, rnd

SCHEMA = "bench string, direction string, engine string, n int, samples int, channels int, cf int, splits int, shape string, mean_s double, median_s double, mb double, mb_per_s double"


#: Timed runs of each point; the experiments average over 100.
RUNS = 3


def timed(run: Callable[[], DataFrame], runs: int | None = None, warmup: int = 1) -> tuple[float, float]:
    """Mean and median seconds to a sink that keeps nothing; the first runs don't count."""
    took, runs = [], runs or RUNS
    for k in range(runs + warmup):
        t = time.perf_counter()
        run().write.format("noop").mode("overwrite").save()
        if k >= warmup:
            took.append(time.perf_counter() - t)
    return statistics.mean(took), statistics.median(took)


_MADE: dict[tuple, DataFrame] = {}


def kept(f):
    """A table of timings that other queries read is made once in a session."""

    def run(spark, d):
        if spark is None:
            return f(spark, d)
        key = (spark.sparkContext.applicationId, d, f.__name__)
        if key not in _MADE:
            _MADE[key] = f(spark, d)
        return _MADE[key]

    run.__name__ = f.__name__
    return run


def sweep_input(spark: SparkSession, d: str, side: int, samples: int, dense: bool) -> DataFrame:
    """Planes or blocks of a point of a sweep: written once in a session, over all cores."""
    from .training import spread, written

    key = (spark.sparkContext.applicationId, d, side, samples, dense)
    if key not in _MADE:
        planes = raster.sweep_cube(spark, d, side, samples)
        _MADE[key] = written(spread(planes)) if dense else written(codec.to_blocks(sweep_input(spark, d, side, samples, True)))
    return _MADE[key]


def packed_input(spark: SparkSession, d: str, side: int, samples: int, spec: CodecSpec) -> DataFrame:
    """What a decoder of a point of a sweep reads: written once in a session. Block engines read the same records."""
    from .training import written

    dense = spec.engine == "dense"
    spec = replace(spec, engine="dense" if dense else "arrow")
    key = (spark.sparkContext.applicationId, d, side, samples, spec)
    if key not in _MADE:
        _MADE[key] = written(codec.compress(sweep_input(spark, d, side, samples, dense), spec))
    return _MADE[key]


def codec_rows(spark: SparkSession, d: str, bench: str, sizes: list[tuple[int, int]], keeps=(2, 4, 7), direction: str = "both", engine: str = "arrow", splits=(1,), shapes=("corner",), runs: int | None = None) -> list[tuple]:
    """sizes: (side, samples). Inputs are written once, several at a time, before anything is timed; a run is scan, kernel and sink."""
    from .training import together

    specs = [CodecSpec(keep=keep, splits=s, shape=shape, engine=engine) for keep in keeps for s in splits for shape in shapes]
    base = dict(zip(sizes, together(lambda size: sweep_input(spark, d, *size, engine == "dense"), sizes), strict=True))
    out = []
    for side, samples in sizes:
        mb, blocks = samples * 3 * side * side * 8 / 1e6, base[side, samples]
        made = dict(zip(specs, together(lambda spec: packed_input(spark, d, side, samples, spec), specs), strict=True)) if direction != "compress" else {}  # noqa: B023
        for spec in specs:
            for way, f in (("compress", lambda: codec.compress(blocks, spec)), ("decompress", lambda: codec.decompress(made[spec], spec))):  # noqa: B023
                if direction in ("both", way):
                    mean, median = timed(f, runs)
                    out.append((bench, way, engine, side, samples, 3, spec.keep, spec.splits, spec.shape, mean, median, mb, mb / mean))
    return out


def rows_of(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    return spark.createDataFrame(rows, SCHEMA)


#: (side, samples) of the sweeps over resolution and over the batch, and the kept corners: a series for each ratio.
RESOLUTIONS = [(n, 100) for n in (32, 64, 128, 256, 512)]
BATCHES = [(64, n) for n in (10, 50, 100, 500, 1000, 2000, 5000)]
KEEPS = (2, 3, 4, 5, 6, 7)
#: The one-process engine holds its input, so its largest side has fewer samples.
ENGINE_SIZES = [(32, 100), (64, 100), (128, 100), (256, 100), (512, 25)]


@query()
@kept
def bench_res_compress(spark, d):
    return rows_of(spark, codec_rows(spark, d, "resolution", RESOLUTIONS, KEEPS, "compress"))


@query()
@kept
def bench_res_decompress(spark, d):
    return rows_of(spark, codec_rows(spark, d, "resolution", RESOLUTIONS, KEEPS, "decompress"))


@query()
@kept
def bench_bd_compress(spark, d):
    return rows_of(spark, codec_rows(spark, d, "batch", BATCHES, KEEPS, "compress"))


@query()
@kept
def bench_bd_decompress(spark, d):
    return rows_of(spark, codec_rows(spark, d, "batch", BATCHES, KEEPS, "decompress"))


@query()
def bench_engines(spark, d):
    out = []
    for engine in ("arrow", "sql", "dense"):
        out += codec_rows(spark, d, "engine", RESOLUTIONS, KEEPS, "decompress", engine)
    return rows_of(spark, out + _one_process(spark))


def _one_process(spark: SparkSession) -> list[tuple]:
    """The same kernel in one process without Spark, on the driver, over the sweep's sides."""
    import numpy as np

    from ..functions import kernel

    out = []
    for side, samples in ENGINE_SIZES if spark is not None else ():
        packed_of = np.random.default_rng(0).random((samples * 3 * side * side // 64, 64))
        for keep in KEEPS:
            spec, took = CodecSpec(keep=keep), []
            packed = kernel.encode(packed_of, spec)
            for _ in range(3):
                t = time.perf_counter()
                kernel.decode(packed, spec)
                took.append(time.perf_counter() - t)
            mb = packed_of.nbytes / 1e6
            out.append(("engine", "decompress", "numpy", side, samples, 3, keep, 1, "corner", statistics.mean(took), statistics.median(took), mb, mb / statistics.mean(took)))
    return out


@query()
@kept
def bench_serial(spark, d):
    """Planes of 512 with and without 2 x 2 sub-tiles, against planes of 256."""
    out = codec_rows(spark, d, "serial", [(512, 100)], KEEPS[::-1], "decompress", "dense", (1, 2))
    return rows_of(spark, out + codec_rows(spark, d, "serial", [(256, 100)], KEEPS[::-1], "decompress", "dense"))


#: Samples of 32 x 32 for the triangle: those of the experiment, and so many that a run takes longer than a job's start.
SMALL = [(32, 100), (32, 2000)]


@query()
@kept
def bench_triangle(spark, d):
    return rows_of(spark, codec_rows(spark, d, "triangle", SMALL, KEEPS, "decompress", shapes=("corner", "triangle")))


@query()
def slowdown_table(spark, d):
    """Triangle over corner at equal kept corners; sub-tiles of 512 over whole planes of 256 and of 512, for 10 samples (bench_serial times 100)."""
    x = bench_triangle(spark, d).filter(F.col("samples") == SMALL[1][1])
    c, t = x.filter("shape = 'corner'"), x.filter("shape = 'triangle'").select("cf", F.col("mean_s").alias("t"))
    gain = F.lit(2.0) * F.col("cf") / (F.col("cf") + 1)
    triangle = c.join(t, "cf").select(F.lit("triangle over corner").alias("pair"), "cf", (F.col("t") / F.col("mean_s")).alias("slowdown"), gain.alias("ratio_gain"))
    y = rows_of(spark, codec_rows(spark, d, "serial", [(512, 10)], KEEPS, "decompress", "dense", (1, 2)) + codec_rows(spark, d, "serial", [(256, 10)], KEEPS, "decompress", "dense"))
    one = lambda cond, name: y.filter(cond).select("cf", F.col("mean_s").alias(name))
    z = one("n = 512 AND splits = 2", "serial").join(one("n = 512 AND splits = 1", "whole"), "cf").join(one("n = 256", "quarter"), "cf")
    pairs = [F.struct(F.lit(f"serial over {name}").alias("pair"), (F.col("serial") / F.col(c)).alias("slowdown")) for name, c in (("quarter", "quarter"), ("whole", "whole"))]
    return triangle.unionByName(z.select("cf", F.inline(F.array(*pairs))).select("pair", "cf", "slowdown", F.lit(None).cast("double").alias("ratio_gain")))


@query()
def linearity_fit(spark, d):
    """Time against megabytes, along the batch and along the number of pixels: slope and share explained."""
    batch = codec_rows(spark, d, "batch", [(64, n) for n in (100, 500, 1000, 2000)], (4,), "compress")
    pixels = codec_rows(spark, d, "pixels", [(n, 100) for n in (32, 64, 128, 256)], (4,), "compress")
    return rows_of(spark, batch + pixels).groupBy("bench").agg(F.regr_slope("mean_s", "mb").alias("s_per_mb"), F.regr_r2("mean_s", "mb").alias("r2"))


@query()
def spread_by_ratio(spark, d):
    x = rows_of(spark, codec_rows(spark, d, "spread", [(64, 1000)], KEEPS))
    return x.groupBy("direction").agg((F.stddev("mb_per_s") / F.avg("mb_per_s")).alias("spread"), F.min("mb_per_s").alias("low"), F.max("mb_per_s").alias("high"))


def _step_seconds(spark: SparkSession, d: str) -> tuple[int, float, float]:
    """Text planes, seconds of an epoch that learns their languages from all pixels, and of the same pass with the codec in it."""
    import numpy as np

    from ..functions import kernel
    from ..learn.models import NetBank
    from .training import LANGS, written

    y = F.array_position(F.array(*[F.lit(x) for x in LANGS]), F.col("lang")).cast("int") - 1
    x = written(raster.text_rasters(spark, d, packed=True).filter(F.col("lang").isin(*LANGS)).select(F.col("pixels").alias("x"), y.alias("y"), F.lit(False).alias("test")), "zstd")
    spec, took = CodecSpec(keep=4), []

    def plain(a, b):
        return a / 128 - 0.5, b.astype(int)[None]

    def coded(a, b):
        cells = kernel.blocks_of(a.reshape(-1, 32, 32), 8)
        return plain(kernel.planes_of(kernel.project(cells, spec), 32, 32, 8).reshape(a.shape), b)

    for prepare in (plain, plain, coded):  # the first warms up
        bank = NetBank(1, [1024, 64, len(LANGS)], "softmax", 100, 0.001)
        t = time.perf_counter()
        bank.epoch(x, prepare, lambda *_: np.zeros(1), 1)
        took.append(time.perf_counter() - t)
    return x.count(), took[1], took[2]


@query()
def codec_share_of_training(spark, d):
    """The codec's share of a training pass that degrades each batch before it learns from it."""
    n, without, with_codec = _step_seconds(spark, d)
    return spark.createDataFrame([(n, without, with_codec, max(0.0, 1 - without / with_codec))], "planes long, train_s double, train_with_codec_s double, share double")


@query()
def overlap_ratio(spark, d):
    """Samples a second of the codec over those of a training step on the same planes."""
    from .training import written

    n, step, _ = _step_seconds(spark, d)
    blocks = written(codec.to_blocks(raster.text_rasters(spark, d, packed=True).drop("lang")), "zstd")
    mean, _ = timed(lambda: codec.roundtrip(blocks, CodecSpec(keep=4)))
    return spark.createDataFrame([(n, n / step, n / mean, step / mean)], "planes long, train_per_s double, codec_per_s double, ratio double").select("planes", rnd("train_per_s", 1).alias("train_per_s"), rnd("codec_per_s", 1).alias("codec_per_s"), rnd("ratio", 4).alias("ratio"))
