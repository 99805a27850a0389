"""Accuracy and size measures over blocks, and their comparison with a base run."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def squared_error(a: Column | str, b: Column | str) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda s, v: s + v)


def largest_error(a: Column | str, b: Column | str) -> Column:
    return F.array_max(F.zip_with(a, b, lambda x, y: F.abs(x - y)))


def fidelity(pairs: DataFrame, original: str, decoded: str, *by: str) -> DataFrame:
    """Mean squared error, largest error, kept share of energy and peak signal-to-noise ratio, per group."""
    energy = lambda c: F.aggregate(F.transform(c, lambda v: v * v), F.lit(0.0), lambda s, v: s + v)
    x = pairs.groupBy(*by).agg(
        F.sum(squared_error(original, decoded)).alias("se"), F.sum(F.size(original)).alias("pixels"), F.max(largest_error(original, decoded)).alias("max_error"),
        F.sum(energy(original)).alias("e0"), F.sum(energy(decoded)).alias("e1"), F.max(F.array_max(original)).alias("hi"), F.min(F.array_min(original)).alias("lo"),
    )
    mse = F.col("se") / F.col("pixels")
    return x.select(*by, "pixels", mse.alias("mse"), "max_error", (F.col("e1") / F.col("e0")).alias("energy_kept"), (10 * F.log10((F.col("hi") - F.col("lo")) ** 2 / mse)).alias("psnr"))


def against_base(metrics: DataFrame, base: str = "base") -> DataFrame:
    """metrics: (workload, codec, cf, epoch, split, metric, value). Adds the base run's value, the difference and the difference in percent."""
    keys = ["workload", "epoch", "split", "metric"]
    b = metrics.filter(F.col("codec") == base).select(*keys, F.col("value").alias("base_value"))
    x = metrics.filter(F.col("codec") != base).join(b, keys)
    diff = F.col("value") - F.col("base_value")
    return x.withColumn("difference", diff).withColumn("percent", F.when(F.col("base_value") != 0, 100 * diff / F.col("base_value")))


def within(compared: DataFrame, percent: float = 3.0) -> DataFrame:
    return compared.withColumn("within", F.abs("percent") <= percent)
