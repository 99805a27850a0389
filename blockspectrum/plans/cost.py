"""Costs in closed form: ratios, operation counts, operator memory and what fits a device."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

# The devices compared (name, compute units, on-chip MB, MB of one unit, architecture).
DEVICES = (
    ("W", 850000, 40000.0, 0.048, "wafer-scale dataflow"),
    ("R", 1280, 640.0, 0.5, "reconfigurable dataflow"),
    ("S", 5120, 230.0, 0.045, "pipelined SIMD streaming"),
    ("M", 1472, 900.0, 0.61, "many-core MIMD"),
)
# The image sets used (name, GB, task, channels, height, width).
DATASETS = (
    ("photos", 167.62, "classify", 3, 32, 32),
    ("micrographs", 5.0, "denoise", 1, 256, 256),
    ("optics", 27.0, "reconstruct", 1, 200, 200),
    ("clouds", 187.0, "segment", 9, 256, 256),
)


def flops_compress(n, keep):
    """Multiplications and additions of the two dense products that compress an n x n plane."""
    k = keep * n / 8
    return k * n * (2 * n - 1) + k * k * (2 * n - 1)


def flops_decompress(n, keep):
    k = keep * n / 8
    return n * k * (2 * k - 1) + n * n * (2 * k - 1)


def flops_block_compress(keep):
    """The same by 8 x 8 blocks, for one block."""
    return 120 * keep + 15 * keep * keep


def flops_block_decompress(keep):
    return (2 * keep - 1) * (8 * keep + 64)


def operator_elements(n, keep, splits=1):
    """Elements of one folded operator."""
    return (keep * n / 8 / splits) * (n / splits)


def grid(spark: SparkSession, sides=(32, 64, 128, 256, 512), keeps=range(2, 8)) -> DataFrame:
    return spark.createDataFrame([(n, k) for n in sides for k in keeps], "n int, cf int")


def flops_grid(spark: SparkSession, planes: DataFrame) -> DataFrame:
    """planes: (n, planes), how many planes of a side the input makes. Counts for one plane, and for all of them."""
    n, k = F.col("n").cast("double"), F.col("cf").cast("double")
    long = lambda c: F.round(c).cast("long")
    blocks = n * n / 64
    x = grid(spark).select("n", "cf", long(flops_compress(n, k)).alias("dense_compress"), long(flops_decompress(n, k)).alias("dense_decompress"), long(blocks * flops_block_compress(k)).alias("block_compress"), long(blocks * flops_block_decompress(k)).alias("block_decompress"))
    return x.join(F.broadcast(planes), "n").withColumns({"dense_total": F.col("planes") * F.col("dense_compress"), "block_total": F.col("planes") * F.col("block_compress")})


def devices(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(DEVICES, "name string, units long, on_chip_mb double, mb_per_unit double, arch string")


def datasets(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(DATASETS, "name string, gb double, task string, channels int, h int, w int")


#: Buffers that a compiled codec holds for each plane of a batch, in planes: input, intermediate and output. The stated
#: outcomes of device S (1000 samples of 64 x 64 run, 2000 don't; 100 of 256 x 256 run) leave 2.34 to 2.92.
BUFFERS = 2.5
#: Devices that hold a whole plane in one memory unit, and the largest side that a matrix unit takes.
PLANE_IN_UNIT, LARGEST_SIDE = ("R",), {"S": 320}

# Outcomes stated for 3-channel batches (device, side, samples, sub-tiles an axis, whether it ran).
STATED = (
    *((name, n, 100, 1, True) for name in ("W", "R", "S", "M") for n in (32, 64, 128, 256)),
    ("W", 512, 100, 1, True), ("R", 512, 100, 1, False), ("S", 512, 100, 1, False), ("M", 512, 100, 1, True), ("R", 512, 100, 2, True), ("M", 512, 100, 2, True),
    *((name, 64, b, 1, True) for name in ("W", "R", "M") for b in (10, 1000, 2000, 5000)), ("S", 64, 10, 1, True), ("S", 64, 1000, 1, True), ("S", 64, 2000, 1, False), ("S", 64, 5000, 1, False),
)


def feasible(name: Column, n: Column, samples: Column, splits: Column, on_chip_mb: Column, mb_per_unit: Column, channels: int = 3) -> Column:
    """Whether a codec of float32 planes compiles: a serial step's buffers within the device's memory, a sub-tile within a
    unit where a unit holds whole planes, its side within the matrix unit. MB are 2^20 bytes."""
    side = F.ceil(n / splits)
    plane = side * side * 4.0
    ok = plane * channels * samples * BUFFERS <= on_chip_mb * (1 << 20)
    ok &= ~name.isin(*PLANE_IN_UNIT) | (plane <= mb_per_unit * (1 << 20))
    for device, most in LARGEST_SIDE.items():
        ok &= (name != device) | (side <= most)
    return ok


def _cases(spark: SparkSession, cases: list[tuple]) -> DataFrame:
    return spark.createDataFrame(cases, "n int, samples int, splits int")


def batches(planes: Column, samples: Column, channels: int = 3) -> Column:
    """Batches of `samples` that planes make, the last one perhaps smaller."""
    return F.ceil(planes / (samples * channels))


#: Sides and batches of the grid of what compiles.
SIDES, BATCHES = (32, 64, 128, 256, 362, 363, 512), (10, 500, 1000, 2000, 5000)


def feasible_grid(spark: SparkSession, planes: DataFrame) -> DataFrame:
    """What compiles on each device, by side, batch and sub-tiles, and the batches that the input's planes (n, planes) make."""
    cases = [(n, 100, s) for n in SIDES for s in (1, 2)] + [(64, b, 1) for b in BATCHES]
    x = devices(spark).crossJoin(F.broadcast(_cases(spark, cases)))
    fits = feasible(*[F.col(c) for c in ("name", "n", "samples", "splits", "on_chip_mb", "mb_per_unit")])
    return x.join(F.broadcast(planes), "n").select("name", "n", "samples", "splits", fits.alias("fits"), batches(F.col("planes"), F.col("samples")).alias("batches"))


def feasible_against_stated(spark: SparkSession, planes: DataFrame) -> DataFrame:
    """The stated outcomes beside the model's, and the batches that the input's planes (n, planes) make."""
    x = spark.createDataFrame(STATED, "device string, n int, samples int, splits int, ran boolean").join(F.broadcast(devices(spark)), F.col("device") == F.col("name"))
    fits = feasible(*[F.col(c) for c in ("name", "n", "samples", "splits", "on_chip_mb", "mb_per_unit")])
    return x.join(F.broadcast(planes), "n").select("name", "n", "samples", "splits", "ran", fits.alias("fits"), batches(F.col("planes"), F.col("samples")).alias("batches"))
