"""Codecs for SQL text and other user code: scalar, grouped and table functions."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from . import kernel
from .spec import CodecSpec


def pandas_codec(spec: CodecSpec, decode: bool = False):
    f = kernel.decode if decode else kernel.encode

    @F.pandas_udf("array<double>")
    def run(cells: pd.Series) -> pd.Series:
        return pd.Series(list(f(np.stack(cells.to_numpy()).astype(float), spec)) if len(cells) else [])

    return run


def arrow_codec(spec: CodecSpec, decode: bool = False):
    f = kernel.decode if decode else kernel.encode

    @F.arrow_udf("array<double>")
    def run(cells: pa.Array) -> pa.Array:
        return kernel.lists_of(f(kernel.matrix_of(cells), spec)) if len(cells) else pa.array([], pa.list_(pa.float64()))

    return run


def psnr_aggregate(peak: float):
    """Grouped aggregate over two columns of pixels."""

    @F.pandas_udf("double")
    def run(a: pd.Series, b: pd.Series) -> float:
        return float(10 * np.log10(peak * peak / np.mean((a.to_numpy() - b.to_numpy()) ** 2)))

    return run


def unpack_block(keep: int):
    """Table function: (i, j, coef) of a packed block."""

    @F.udtf(returnType="i int, j int, coef double")
    class Unpack:
        def eval(self, kept: list) -> Iterator[tuple]:
            for p, c in enumerate(kept):
                yield p // keep, p % keep, c

    return Unpack


def unpack_table_arrow(keep: int):
    """Table function over a whole table of (sample_id, kept): (sample_id, i, j, coef), a batch at a time."""

    @F.arrow_udtf(returnType="sample_id long, i int, j int, coef double")
    class Unpack:
        def eval(self, batch: pa.RecordBatch) -> Iterator[pa.Table]:
            if not len(batch):
                return
            values = kernel.matrix_of(batch.column(1))
            p = np.tile(np.arange(values.shape[1]), len(values))
            ids = np.repeat(batch.column(0).to_numpy(), values.shape[1])
            yield pa.table({"sample_id": pa.array(ids, pa.int64()), "i": pa.array(p // keep, pa.int32()), "j": pa.array(p % keep, pa.int32()), "coef": pa.array(values.ravel())})

    return Unpack


def register(spark: SparkSession, spec: CodecSpec) -> None:
    """bs_encode(array) and bs_decode(array) in SQL."""
    spark.udf.register("bs_encode", pandas_codec(spec))
    spark.udf.register("bs_decode", pandas_codec(spec, True))
