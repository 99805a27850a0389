"""Chooses plans that Catalyst cannot find: one encoding for several codecs, answers from coefficients, codecs by budget."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions import kernel
from ..functions.spec import CodecSpec


def sweep(blocks: DataFrame, keeps: tuple[int, ...] = tuple(range(1, 9)), triangle: bool = False) -> DataFrame:
    """Squared error of every codec from one full transform: by orthonormality it is the energy of what is dropped.

    (sample_id, channel, by, bx, cf, kept, sq_error); nothing is decoded, and no codec is run twice.
    """
    i, j = np.divmod(np.arange(64), 8)
    order = i + j if triangle else np.maximum(i, j)
    out = np.stack([order >= k for k in keeps], axis=1).astype(float)  # what each codec drops

    def f(m: np.ndarray) -> np.ndarray:
        return kernel.encode(m, CodecSpec(keep=8)) ** 2 @ out

    x = blocks.select("sample_id", "channel", "by", "bx", "cells")
    fields = [T.StructField("dropped", T.ArrayType(T.DoubleType())) if c.name == "cells" else c for c in x.schema.fields]
    x = x.mapInArrow(kernel.array_map("cells", "dropped", f), T.StructType(fields)).select("sample_id", "channel", "by", "bx", F.posexplode("dropped").alias("p", "sq_error"))
    of = lambda values: F.get(F.array(*[F.lit(int(v)) for v in values]), F.col("p"))
    return x.select("sample_id", "channel", "by", "bx", of(keeps).alias("cf"), of([k * (k + 1) // 2 if triangle else k * k for k in keeps]).alias("kept"), "sq_error")


def least_keep(blocks: DataFrame, most_mse: float) -> DataFrame:
    """For each plane the smallest codec whose mean squared error is within the budget."""
    x = sweep(blocks).groupBy("sample_id", "channel", "cf").agg((F.sum("sq_error") / F.count("*") / 64).alias("mse"))
    return x.filter(F.col("mse") <= most_mse).groupBy("sample_id", "channel").agg(F.min("cf").alias("cf"))


def choose_spec(blocks: DataFrame, most_mse: float, fraction: float = 0.001, seed: int = 1) -> CodecSpec:
    """One codec for a data set, from a sample of its blocks; the sample only picks the codec."""
    some = blocks.sample(fraction, seed) if fraction < 1 else blocks
    row = sweep(some).groupBy("cf").agg((F.sum("sq_error") / F.count("*") / 64).alias("mse")).filter(F.col("mse") <= most_mse).agg(F.min("cf")).first()
    return CodecSpec(keep=row[0] or 8)


# Answers that need no decoding.


def block_sum(kept: Column) -> Column:
    """Sum of a block's pixels: 8 times its first coefficient."""
    return F.get(kept, F.lit(0)) * 8


def energy(kept: Column) -> Column:
    return F.aggregate(F.transform(kept, lambda c: c * c), F.lit(0.0), lambda a, x: a + x)


def inner_product(a: Column, b: Column) -> Column:
    """Inner product of two blocks as far as their kept coefficients tell."""
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)
