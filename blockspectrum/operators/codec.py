"""Codecs over DataFrames.

Blocks: (sample_id, channel, by, bx, cells). Planes: (sample_id, channel, h, w, pixels). Values are arrays, or for the
Arrow engine doubles packed in a binary or code points kept as text, which pass to Python and back as they are. Both have one record a row, so
encoding and decoding are narrow: no row moves. Only reassembling planes from blocks shuffles.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions import kernel
from ..functions.basis import basis, triangle_index
from ..functions.spec import CodecSpec

D = T.ArrayType(T.DoubleType())


def _mapped(df: DataFrame, column: str, out: str, f, store: str = "double") -> DataFrame:
    kind = T.ArrayType(T.DoubleType() if store == "double" else T.FloatType()) if isinstance(df.schema[column].dataType, T.ArrayType) else T.BinaryType()
    fields = [T.StructField(out, kind) if c.name == column else c for c in df.schema.fields]
    return df.mapInArrow(kernel.array_map(column, out, f, store), T.StructType(fields))


# ---- SQL engine: the same products as Column expressions -------------------------------------------


def gather(array: Column | str, index: list[int] | tuple[int, ...]) -> Column:
    """The elements at the given places."""
    array = F.col(array) if isinstance(array, str) else array
    return F.transform(F.array(*[F.lit(int(i)) for i in index]), lambda i: F.get(array, i))


def scatter(array: Column | str, index: list[int] | tuple[int, ...], size: int) -> Column:
    """An array of `size` with the elements at the given places and zeros elsewhere."""
    array = F.col(array) if isinstance(array, str) else array
    slot = {int(k): s for s, k in enumerate(index)}
    return F.transform(F.array(*[F.lit(slot.get(k, -1)) for k in range(size)]), lambda s: F.when(s < 0, F.lit(0.0)).otherwise(F.get(array, s).cast("double")))


def _sums(df: DataFrame, array: str, size: int, first: list[dict[int, float]], second: list[dict[int, float]], out: str) -> DataFrame:
    """Weighted sums of an array's elements, then of these: `out` instead of `array`. Columns between carry the values, so
    that no sum is computed (or written into a plan) once for each of its uses."""
    keys = ["`" + c.replace("`", "``") + "`" for c in df.columns if c != array]
    own = "_" * max(map(len, df.columns))  # longer than any other name, with what follows

    def added(weights: dict[int, float], of: str) -> str:
        return " + ".join(f"{of}{k} * {w!r}D" for k, w in weights.items()) or "0D"

    # Fused with its neighbours a projection is one method, too long for the JVM to compile: an expression without a
    # compiled form keeps it apart, in short methods. And a filter (as an explode infers one of `out`) would take all sums
    # below, once for each use: it does not pass what is not deterministic. Only nulls reach both, and they stay null.
    apart = lambda c, of: f"coalesce({c}, if(spark_partition_id() < 0, get(transform(array({of}0), v -> v), 0), NULL))"
    x = df.selectExpr(*keys, *[f"CAST(get(`{array}`, {k}) AS DOUBLE) AS {own}a{k}" for k in range(size)])
    for weights, of in ((first, f"{own}a"), (second, f"{own}b")):
        sums = [added(w, of) for w in weights]
        sums[0] = apart(sums[0], of)
        x = x.selectExpr(*keys, *([f"{c} AS {own}b{k}" for k, c in enumerate(sums)] if weights is first else [f"array({', '.join(sums)}) AS {out}"]))
    return x


def _places(spec: CodecSpec) -> list[tuple[int, int]]:
    k = spec.keep
    return [(i, j) for i in range(k) for j in range(k) if spec.shape == "corner" or i + j < k]


def encode_columns(df: DataFrame, spec: CodecSpec) -> DataFrame:
    """cells to kept: one axis after the other."""
    t, b = basis(spec.block, spec.basis).tolist(), spec.block
    rows = [{y * b + x: t[i][y] for y in range(b)} for i in range(spec.keep) for x in range(b)]
    return _sums(df, "cells", b * b, rows, [{i * b + x: t[j][x] for x in range(b)} for i, j in _places(spec)], "kept")


def decode_columns(df: DataFrame, spec: CodecSpec) -> DataFrame:
    """kept to cells: one axis after the other."""
    t, b, places = basis(spec.block, spec.basis).tolist(), spec.block, _places(spec)
    rows = [{s: t[j][x] for s, (at, j) in enumerate(places) if at == i} for i in range(spec.keep) for x in range(b)]
    return _sums(df, "kept", len(places), rows, [{i * b + x: t[i][y] for i in range(spec.keep)} for y in range(b) for x in range(b)], "cells")


# ---- blocks and planes ----------------------------------------------------------------------------------


def to_blocks(planes: DataFrame, spec: CodecSpec = CodecSpec()) -> DataFrame:  # noqa: B008
    """One row for each block. The edge rule of the spec makes the sides fit. Narrow. Packed values and text stay so."""
    b = spec.block
    stored = planes.schema["pixels"].dataType
    pack = {T.StringType: kernel.texts_of, T.BinaryType: lambda m: kernel.packed_of(m, np.float64)}.get(type(stored), kernel.lists_of)

    def run(batches):
        import pyarrow as pa

        for batch in batches:
            ids, channels, hs, ws = (batch.column(c).to_numpy(zero_copy_only=False) for c in range(4))
            for h, w in sorted(set(zip(hs.tolist(), ws.tolist()))):
                rows = np.flatnonzero((hs == h) & (ws == w))
                sides = spec.side(h), spec.side(w)
                if not all(sides):
                    continue
                per = (sides[0] // b) * (sides[1] // b)
                step = max(1, (1 << 18) // (per * b * b))  # planes at a time
                for lo in range(0, len(rows), step):
                    own = rows[lo : lo + step]
                    pixels = kernel.matrix_of(batch.column(4).take(pa.array(own)))
                    cells = kernel.blocks_of(kernel.fit_edges(pixels.reshape(-1, h, w), *sides, spec.edge), b)
                    at = np.tile(np.arange(per), len(own))
                    wide = sides[1] // b
                    yield pa.RecordBatch.from_arrays(
                        [pa.array(np.repeat(ids[own], per)), pa.array(np.repeat(channels[own], per), pa.int32()), pa.array(at // wide, pa.int32()), pa.array(at % wide, pa.int32()), pack(cells)],
                        ["sample_id", "channel", "by", "bx", "cells"],
                    )

    kind = planes.schema["sample_id"].dataType.simpleString()
    cells = "array<double>" if isinstance(stored, T.ArrayType) else stored.simpleString()
    x = planes.select("sample_id", F.col("channel").cast("int"), F.col("h").cast("int"), F.col("w").cast("int"), "pixels")
    return x.mapInArrow(run, f"sample_id {kind}, channel int, by int, bx int, cells {cells}")


def to_planes(blocks: DataFrame, block: int = 8, column: str = "cells") -> DataFrame:
    """Planes from blocks: the one step that shuffles, by plane."""
    x = blocks.groupBy("sample_id", "channel").agg(F.array_sort(F.collect_list(F.struct("by", "bx", F.col(column).alias("c")))).alias("bs"))
    wide = F.array_max(F.transform("bs", lambda s: s["bx"])) + 1
    high = F.array_max(F.transform("bs", lambda s: s["by"])) + 1
    x = x.withColumn("h", high * block).withColumn("w", wide * block)
    pixels = F.flatten(
        F.transform(F.sequence(F.lit(0), F.col("h") - 1), lambda y: F.flatten(F.transform(F.sequence(F.lit(0), (F.col("w") / block).cast("int") - 1), lambda bx: F.slice(F.get("bs", (F.floor(y / block) * (F.col("w") / block) + bx).cast("int"))["c"], (y % block * block + 1).cast("int"), F.lit(block))))))
    return x.select("sample_id", "channel", "h", "w", pixels.alias("pixels"))


def compress(df: DataFrame, spec: CodecSpec) -> DataFrame:
    """Blocks to (…, kept) or planes to (…, y), with arrays of the fixed size of the spec."""
    if spec.engine == "dense":
        return _dense(df, spec, True, "pixels", "y")
    if "pixels" in df.columns:
        df = to_blocks(df, spec)
    if spec.engine == "sql":
        kept = encode_columns(df, spec)
        return kept if spec.store == "double" else kept.withColumn("kept", F.col("kept").cast("array<float>"))
    return _mapped(df, "cells", "kept", lambda m: kernel.encode(m, spec), spec.store)


def decompress(df: DataFrame, spec: CodecSpec) -> DataFrame:
    if spec.engine == "dense":
        return _dense(df, spec, False, "y", "pixels")
    if spec.engine == "sql":
        return decode_columns(df, spec)
    return _mapped(df, "kept", "cells", lambda m: kernel.decode(m, spec))


def roundtrip(df: DataFrame, spec: CodecSpec) -> DataFrame:
    """Encoding and decoding fused: one pass of a batch through Python."""
    if spec.engine != "arrow" or spec.store != "double":
        return decompress(compress(df, spec), spec)
    return _mapped(to_blocks(df, spec) if "pixels" in df.columns else df, "cells", "cells", lambda m: kernel.project(m, spec))


def _dense(df: DataFrame, spec: CodecSpec, encode, column: str, out: str) -> DataFrame:
    """Whole planes by dense products; planes of equal sides go through them together, some megabytes at a time."""

    def coded(m: np.ndarray, h: int, w: int) -> np.ndarray:
        sides = spec.side(h), spec.side(w)
        if encode:
            return kernel.dense_encode(kernel.fit_edges(m.reshape(-1, h, w), *sides, spec.edge), spec).reshape(len(m), -1)
        return kernel.dense_decode(m, *sides, spec)[:, :h, :w].reshape(len(m), -1)

    def run(batches):
        import pyarrow as pa

        for batch in batches:
            names = list(batch.schema.names)
            at = names.index(column)
            hs, ws = (batch.column(names.index(c)).to_numpy() for c in "hw")
            for h, w in sorted(set(zip(hs.tolist(), ws.tolist()))):
                rows = np.flatnonzero((hs == h) & (ws == w))
                step = max(1, (1 << 20) // (h * w))
                for lo in range(0, len(rows), step):
                    part = batch.take(pa.array(rows[lo : lo + step]))
                    columns = list(part.columns)
                    columns[at] = kernel.lists_of(coded(kernel.matrix_of(columns[at]), h, w))
                    yield pa.RecordBatch.from_arrays(columns, [out if k == at else n for k, n in enumerate(names)])

    fields = [T.StructField(out, D) if c.name == column else c for c in df.schema.fields]
    return df.mapInArrow(run, T.StructType(fields))


def split_tiles(planes: DataFrame, splits: int) -> DataFrame:
    """One row for each of splits x splits sub-tiles: (sample_id, channel, ty, tx, h, w, pixels). Serial chunks become parallel rows."""
    at = planes.withColumn("o", F.explode(F.sequence(F.lit(0), F.lit(splits * splits - 1))))
    at = at.withColumn("ty", F.floor(F.col("o") / splits).cast("int")).withColumn("tx", (F.col("o") % splits).cast("int"))
    at = at.withColumn("sh", (F.col("h") / splits).cast("int")).withColumn("sw", (F.col("w") / splits).cast("int")).withColumnRenamed("w", "whole")
    pixels = F.flatten(F.transform(F.sequence(F.lit(0), F.col("sh") - 1), lambda y: F.slice("pixels", ((F.col("ty") * F.col("sh") + y) * F.col("whole") + F.col("tx") * F.col("sw") + 1).cast("int"), F.col("sw"))))
    return at.select("sample_id", "channel", "ty", "tx", F.col("sh").alias("h"), F.col("sw").alias("w"), pixels.alias("pixels"))


def keep_zeros(cells: Column, mask: Column) -> Column:
    """Decoded cells with the zeros of the original put back; mask: one boolean a cell."""
    return F.zip_with(cells, mask, lambda c, z: F.when(z, F.lit(0.0)).otherwise(c))


def zero_bits(cells: Column) -> Column:
    """One bit for each of at most 64 values, in a long: whether it is zero."""
    return F.aggregate(F.transform(cells, lambda v, p: F.when(v == 0, F.call_function("shiftleft", F.lit(1).cast("long"), p)).otherwise(F.lit(0).cast("long"))), F.lit(0).cast("long"), lambda a, b: a.bitwiseOR(b))


def keep_zero_bits(cells: Column, bits: Column) -> Column:
    """Decoded cells with the zeros that the bits name put back."""
    return F.transform(cells, lambda v, p: F.when(F.call_function("shiftright", bits, p).bitwiseAND(F.lit(1).cast("long")) == 1, F.lit(0.0)).otherwise(v))


def coefficients(blocks: DataFrame, spec: CodecSpec = CodecSpec(keep=8)) -> DataFrame:  # noqa: B008
    """Long form: one row for each kept coefficient (i, j, coef)."""
    kept = compress(blocks, spec)
    keys = [c for c in kept.columns if c != "kept"]
    index = triangle_index(spec.keep) if spec.shape == "triangle" else range(spec.keep**2)
    at = F.array(*[F.lit(int(k)) for k in index])
    x = kept.select(*keys, F.posexplode("kept").alias("p", "coef")).withColumn("k", F.get(at, F.col("p")))
    return x.select(*keys, F.floor(F.col("k") / spec.keep).cast("int").alias("i"), (F.col("k") % spec.keep).cast("int").alias("j"), F.col("coef").cast("double").alias("coef"))
