"""Quantised transform coding with a quality factor: the classic image codec's lossy part, and its entropy coding."""

from __future__ import annotations

import heapq

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions import kernel
from ..functions.basis import zigzag_index
from ..functions.spec import CodecSpec
from ..operators.codec import gather

# The luminance table of the public still-image standard, row by row.
LUMINANCE = (
    16, 11, 10, 16, 24, 40, 51, 61,
    12, 12, 14, 19, 26, 58, 60, 55,
    14, 13, 16, 24, 40, 57, 69, 56,
    14, 17, 22, 29, 51, 87, 80, 62,
    18, 22, 37, 56, 68, 109, 103, 77,
    24, 35, 55, 64, 81, 104, 113, 92,
    49, 64, 78, 87, 103, 121, 120, 101,
    72, 92, 95, 98, 112, 100, 103, 99,
)


# The chrominance table of the same standard, row by row.
CHROMINANCE = (
    17, 18, 24, 47, 99, 99, 99, 99,
    18, 21, 26, 66, 99, 99, 99, 99,
    24, 26, 56, 99, 99, 99, 99, 99,
    47, 66, 99, 99, 99, 99, 99, 99,
    99, 99, 99, 99, 99, 99, 99, 99,
    99, 99, 99, 99, 99, 99, 99, 99,
    99, 99, 99, 99, 99, 99, 99, 99,
    99, 99, 99, 99, 99, 99, 99, 99,
)


def scaled_table(quality: int, table: tuple[int, ...] = LUMINANCE) -> list[int]:
    """Quantiser steps for a quality of 1 to 100."""
    percent = 5000 // quality if quality < 50 else 200 - 2 * quality
    return [min(255, max(1, (v * percent + 50) // 100)) for v in table]


def nonzero_shares(blocks: DataFrame, qualities: tuple[int, ...], chroma: tuple[int, ...] = ()) -> DataFrame:
    """(channel, quality, i, j, share): the share of blocks whose level is not zero. One transform serves all qualities, and a
    batch leaves one row for each channel, quality and place. chroma: channels that the chrominance table is for."""

    def run(batches):
        import pyarrow as pa

        for batch in batches:
            if not len(batch):
                continue
            channel, c = batch.column(0).to_numpy(), np.round(kernel.encode(kernel.matrix_of(batch.column(1)) - 128, CodecSpec(keep=8)), 9)
            out = [[] for _ in range(5)]
            for ch in np.unique(channel).tolist():
                own, table = c[channel == ch], CHROMINANCE if ch in chroma else LUMINANCE
                for q in qualities:
                    hits = (np.floor(own / np.array(scaled_table(q, table), float) + 0.5) != 0).sum(axis=0)
                    for k, v in enumerate((np.full(64, ch), np.full(64, q), np.arange(64), hits, np.full(64, len(own)))):
                        out[k].append(v)
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(v), pa.int32() if k < 3 else pa.int64()) for k, v in enumerate(out)], ["channel", "quality", "p", "hits", "n"])

    x = blocks.select(F.col("channel").cast("int").alias("channel"), "cells").mapInArrow(run, "channel int, quality int, p int, hits long, n long")
    g = x.groupBy("channel", "quality", "p").agg(F.round(F.sum("hits") / F.sum("n"), 6).alias("share"))
    return g.select("channel", "quality", F.floor(F.col("p") / 8).cast("int").alias("i"), (F.col("p") % 8).cast("int").alias("j"), (F.col("share") + 0.0).alias("share"))


def quantised_dct(blocks: DataFrame, quality: int, column: str = "cells") -> DataFrame:
    """blocks (cells in 0..255) to `levels`: 64 integers, after the level shift."""
    q = np.array(scaled_table(quality), float)
    keep = CodecSpec(keep=8)

    def f(m: np.ndarray) -> np.ndarray:
        return np.floor(np.round(kernel.encode(m - 128, keep), 9) / q + 0.5)  # so that ties don't hang on the order of sums

    fields = [T.StructField("levels", T.ArrayType(T.DoubleType())) if c.name == column else c for c in blocks.schema.fields]
    out = blocks.mapInArrow(kernel.array_map(column, "levels", f), T.StructType(fields))
    return out.withColumn("levels", F.transform("levels", lambda v: v.cast("int")))


def dequantised(levels: DataFrame, quality: int) -> DataFrame:
    q = np.array(scaled_table(quality), float)
    x = levels.withColumn("levels", F.col("levels").cast("array<double>"))
    fields = [T.StructField("cells", T.ArrayType(T.DoubleType())) if c.name == "levels" else c for c in x.schema.fields]
    return x.mapInArrow(kernel.array_map("levels", "cells", lambda m: kernel.decode(m * q, CodecSpec(keep=8)) + 128), T.StructType(fields))


def zigzag(levels: Column | str) -> Column:
    return gather(levels, zigzag_index(8))


def run_length(vector: Column | str) -> Column:
    """(run, level) for each nonzero level, with the zeros before it; (0, 0) ends the block if zeros follow."""
    vector = F.col(vector) if isinstance(vector, str) else vector
    start = F.struct(F.lit(0).alias("run"), F.array().cast("array<struct<run:int,level:int>>").alias("out"))
    step = lambda acc, v: F.when(v == 0, F.struct((acc["run"] + 1).alias("run"), acc["out"].alias("out"))).otherwise(F.struct(F.lit(0).alias("run"), F.concat(acc["out"], F.array(F.struct(acc["run"].alias("run"), v.cast("int").alias("level")))).alias("out")))
    end = lambda acc: F.when(acc["run"] > 0, F.concat(acc["out"], F.array(F.struct(F.lit(0).alias("run"), F.lit(0).alias("level"))))).otherwise(acc["out"])
    return F.aggregate(vector, start, step, end)


def run_length_decoded(symbols: Column | str, size: int = 64) -> Column:
    symbols = F.col(symbols) if isinstance(symbols, str) else symbols
    spread = F.flatten(F.transform(F.filter(symbols, lambda s: s["level"] != 0), lambda s: F.concat(F.array_repeat(F.lit(0), s["run"]), F.array(s["level"]))))
    return F.concat(spread, F.array_repeat(F.lit(0), F.lit(size) - F.size(spread)))


def symbol_counts(coded: DataFrame, column: str = "symbols") -> DataFrame:
    x = coded.select(F.explode(column).alias("s"))
    return x.groupBy(F.col("s.run").alias("run"), F.col("s.level").alias("level")).agg(F.count("*").alias("n"))


def code_lengths(counts: dict) -> dict:
    """Lengths of an optimal prefix code."""
    if len(counts) == 1:
        return dict.fromkeys(counts, 1)
    heap = [(n, i, (s,)) for i, (s, n) in enumerate(sorted(counts.items()))]
    heapq.heapify(heap)
    depth, serial = dict.fromkeys(counts, 0), len(heap)
    while len(heap) > 1:
        (n, _, a), (m, _, b) = heapq.heappop(heap), heapq.heappop(heap)
        for s in a + b:
            depth[s] += 1
        heapq.heappush(heap, (n + m, serial, a + b))
        serial += 1
    return depth


def code_book(counts: dict) -> dict[object, str]:
    """Canonical prefix code: codes of one length are consecutive."""
    code, last, out = 0, 0, {}
    for s, n in sorted(code_lengths(counts).items(), key=lambda x: (x[1], x[0])):
        code <<= n - last
        out[s], code, last = format(code, f"0{n}b"), code + 1, n
    return out


def huffman_book(coded: DataFrame, column: str = "symbols", most: int = 1 << 20) -> dict:
    """Code of (run, level) symbols; the alphabet is bounded by the level range times 64."""
    rows = symbol_counts(coded, column).limit(most + 1).collect()
    if len(rows) > most:
        raise ValueError("the alphabet is larger than a code book may be")
    return code_book({(r["run"], r["level"]): r["n"] for r in rows}) if rows else {}


def huffman_bits(coded: DataFrame, book: dict, column: str = "symbols") -> DataFrame:
    """coded with `bits`, the length of each block's code."""
    spark = coded.sparkSession
    table = spark.createDataFrame([(r, v, len(c)) for (r, v), c in book.items()] or [(0, 0, 0)], "run int, level int, n int")
    keys = [c for c in coded.columns if c != column]
    x = coded.select(*keys, F.explode(column).alias("s")).join(F.broadcast(table), (F.col("s.run") == F.col("run")) & (F.col("s.level") == F.col("level")))
    return x.groupBy(*keys).agg(F.sum("n").cast("long").alias("bits"))


def entropy_bits(coded: DataFrame, column: str = "symbols") -> DataFrame:
    """Bound for any symbol code: symbols and bits a symbol."""
    total = symbol_counts(coded, column)
    p = F.col("n") / F.col("all")
    whole = total.agg(F.sum("n").alias("all"))
    return total.crossJoin(F.broadcast(whole)).agg(F.sum("n").alias("symbols"), (-F.sum(p * F.log2(p))).alias("entropy"))


def rgb_to_ycc(planes: DataFrame) -> DataFrame:
    """Luma and two colour differences of three-channel planes; the channels of a sample meet in one group of three rows."""
    # Weights of the standard's colour transform.
    m = ((0.299, 0.587, 0.114), (-0.168736, -0.331264, 0.5), (0.5, -0.418688, -0.081312))
    x = planes.groupBy("sample_id", "h", "w").pivot("channel", [0, 1, 2]).agg(F.first("pixels"))
    x = x.select("sample_id", "h", "w", F.arrays_zip(F.col("0").alias("r"), F.col("1").alias("g"), F.col("2").alias("b")).alias("p"))
    rows = F.array(*[F.struct(F.lit(c).alias("channel"), _channel(w).alias("pixels")) for c, w in enumerate(m)])
    return x.select("sample_id", F.inline(rows), "h", "w").select("sample_id", "channel", "h", "w", "pixels")


def _channel(w: tuple[float, float, float]) -> Column:
    return F.transform("p", lambda v: F.coalesce(v["r"], F.lit(0.0)) * w[0] + F.coalesce(v["g"], F.lit(0.0)) * w[1] + F.coalesce(v["b"], F.lit(0.0)) * w[2])


def quantise_levels(value: Column, low: float, high: float, levels: int) -> Column:
    """Integer levels 0 to levels - 1 over a range."""
    return F.greatest(F.lit(0), F.least(F.lit(levels - 1), F.floor((value - low) * levels / (high - low)).cast("int")))


def dft_blocks(cells: np.ndarray, block: int = 8) -> np.ndarray:
    """Two-dimensional discrete Fourier transform with unitary scale: real parts, then imaginary parts."""
    f = np.fft.fft2(cells.reshape(-1, block, block), norm="ortho").reshape(len(cells), -1)
    return np.concatenate([f.real, f.imag], axis=1)
