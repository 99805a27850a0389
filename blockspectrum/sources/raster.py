"""Rasters: whole tables as planes or blocks. Positions come from key arithmetic, so no global order is needed."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import kernel


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def vector_tiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    """embeddings: one 8 x 8 block a row, no shuffle. Also carries the label."""
    x = table(spark, sf_dir, "embeddings")
    return x.select(F.col("vec_id").alias("sample_id"), F.lit(0).alias("channel"), F.lit(0).alias("by"), F.lit(0).alias("bx"), F.col("embedding").cast("array<double>").alias("cells"), "label")


def planes_from_pixels(pixels: DataFrame, h: int, w: int) -> DataFrame:
    """Dense planes from long pixels (sample_id, channel, y, x, value); pixels that are missing are 0."""
    pos = (F.col("y") * w + F.col("x")).cast("int")
    x = pixels.groupBy("sample_id", "channel").agg(F.collect_list(F.struct(pos.alias("p"), F.col("value").cast("double").alias("v"))).alias("m"))
    return _dense(x, h * w, ["sample_id", "channel"]).select("sample_id", "channel", F.lit(h).alias("h"), F.lit(w).alias("w"), F.col("dense").alias("pixels"))


def _dense(rows: DataFrame, size: int, keys: list[str]) -> DataFrame:
    """rows: keys and m, a list of (place, value); gives `dense`, an array of that size with zeros elsewhere."""

    def run(batches):
        for batch in batches:
            m = batch.column(batch.num_columns - 1)
            flat = m.flatten()
            owner = np.repeat(np.arange(len(m)), np.asarray(pc.list_value_length(m)))
            full = np.zeros((len(m), size))
            full[owner, flat.field("p").to_numpy(zero_copy_only=False)] = flat.field("v").to_numpy(zero_copy_only=False)
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], kernel.lists_of(full)], [*keys, "dense"])

    schema = ", ".join(f"`{k}` {rows.schema[k].dataType.simpleString()}" for k in keys)
    return rows.select(*keys, "m").mapInArrow(run, f"{schema}, dense array<double>")


def blocks_from_pixels(pixels: DataFrame, block: int = 8) -> DataFrame:
    """Dense blocks straight from long pixels: only blocks that have a pixel; one shuffle of at most 64 pixels a group."""
    by, bx = (F.floor(F.col(c) / block).cast("int") for c in ("y", "x"))
    pos = (F.col("y") % block * block + F.col("x") % block).cast("int")
    x = pixels.groupBy("sample_id", "channel", by.alias("by"), bx.alias("bx")).agg(F.collect_list(F.struct(pos.alias("p"), F.col("value").cast("double").alias("v"))).alias("m"))
    return _dense(x, block * block, ["sample_id", "channel", "by", "bx"]).withColumnRenamed("dense", "cells")


#: Planes that a text can have: those of the longest string of 2 GB.
PARTS = 1 << 21


def code_planes(text: str, size: int) -> np.ndarray:
    """Code points of a whole text, `size` a row; the last row is filled with zeros."""
    points = np.frombuffer(text.encode("utf-32-le"), "<u4").astype(np.float64)
    full = np.zeros(-(-len(points) // size) * size)
    full[: len(points)] = points
    return full.reshape(-1, size)


def _text_planes(id_: Column, text: Column, side: int, rows: DataFrame, *extra: str, packed: bool = False) -> DataFrame:
    """Code points of whole texts, plane after plane; the last is filled with zeros. Narrow. Packed pixels are text again; planes of some texts leave together (a megapixel at most, if
    none has more)."""
    size = side * side
    pack = kernel.texts_of if packed else kernel.lists_of
    x = rows.select(id_.cast("long").alias("doc"), *extra, F.coalesce(text, F.lit("")).alias("text"))

    def made(batch, of, planes):
        each = np.array([len(p) for p in planes])
        at, n = pa.array(np.repeat(of, each)), int(each.sum())
        sides = pa.array(np.full(n, side, np.int32))
        part = pa.array(np.concatenate([np.arange(m, dtype=np.int32) for m in each]))
        return pa.RecordBatch.from_arrays([*(c.take(at) for c in batch.columns[:-1]), part, pa.array(np.zeros(n, np.int32)), sides, sides, pack(np.concatenate(planes))], [*batch.schema.names[:-1], "part", "channel", "h", "w", "pixels"])

    def run(batches):
        for batch in batches:
            of, planes, held = [], [], 0
            for k, text in enumerate(batch.column(batch.num_columns - 1)):
                full = code_planes(text.as_py(), size)
                if planes and (held + len(full)) * size > 1 << 20:
                    yield made(batch, of, planes)
                    of, planes, held = [], [], 0
                if len(full):
                    of.append(k)
                    planes.append(full)
                    held += len(full)
            if planes:
                yield made(batch, of, planes)

    more = "".join(f", {c} {x.schema[c].dataType.simpleString()}" for c in extra)
    return x.mapInArrow(run, f"doc long{more}, part int, channel int, h int, w int, pixels {'string' if packed else 'array<double>'}")


def text_rasters(spark: SparkSession, sf_dir: str, side: int = 32, packed: bool = False) -> DataFrame:
    """documents: code points as pixels; sample_id = doc_id * PARTS + number of the plane. Packed, they stay text: a string of side * side for each plane."""
    x = _text_planes(F.col("doc_id"), F.col("text"), side, table(spark, sf_dir, "documents"), "lang", packed=packed)
    return x.withColumn("sample_id", F.col("doc") * PARTS + F.col("part")).drop("doc", "part")


def text_planes_by_side(spark: SparkSession, sf_dir: str, sides: tuple[int, ...]) -> DataFrame:
    """documents: how many planes whole texts make at each side (n, planes); one pass for all sides."""
    x = table(spark, sf_dir, "documents").agg(*[F.sum(F.ceil(F.length("text") / (n * n))).alias(f"n{n}") for n in sides])
    return x.select(F.inline(F.array(*[F.struct(F.lit(n).alias("n"), F.coalesce(f"n{n}", F.lit(0)).cast("long").alias("planes")) for n in sides])))


def page_rasters(spark: SparkSession, sf_dir: str, side: int = 256) -> DataFrame:
    """pages: characters of whole pages as pixels, zero-filled."""
    x = _text_planes(F.col("page_id"), F.col("html"), side, table(spark, sf_dir, "pages"))
    return x.withColumn("sample_id", F.col("doc") * PARTS + F.col("part")).drop("doc", "part")


def supplier_pixels(spark: SparkSession, sf_dir: str) -> DataFrame:
    """lineitem: three channels of sums by supplier, part and ship date; sums in cents merge exactly and combine before the shuffle."""
    x = table(spark, sf_dir, "lineitem")
    cents = lambda c: F.round(c * 100).cast("long")
    day = F.datediff(F.col("l_shipdate").cast("date"), F.lit("1995-01-01").cast("date"))
    g = x.groupBy(F.col("l_suppkey").alias("sample_id"), F.pmod("l_partkey", F.lit(32)).cast("int").alias("y"), F.pmod(day, F.lit(32)).cast("int").alias("x")).agg(
        F.sum(cents(F.col("l_quantity"))).alias("q"), F.sum(cents(F.col("l_extendedprice"))).alias("p"), F.sum(cents(F.col("l_extendedprice") * F.col("l_discount"))).alias("d")
    )
    return g.select("sample_id", F.posexplode(F.array(F.col("q"), F.col("p"), F.col("d"))).alias("channel", "c"), "y", "x").select("sample_id", "channel", "y", "x", (F.col("c") / 100.0).alias("value"))


def key_pixels(rows: DataFrame, key: str, value: Column, side: int) -> DataFrame:
    """Pixels whose place is the key: sample = key div side^2."""
    size = side * side
    k = F.col(key)
    return rows.select(F.floor(k / size).cast("long").alias("sample_id"), F.lit(0).alias("channel"), F.floor(k % size / side).cast("int").alias("y"), (k % side).cast("int").alias("x"), value.cast("double").alias("value"))


def price_pixels(spark: SparkSession, sf_dir: str, side: int = 32) -> DataFrame:
    return key_pixels(table(spark, sf_dir, "part"), "p_partkey", F.col("p_retailprice"), side)


def price_planes(spark: SparkSession, sf_dir: str, side: int = 32) -> DataFrame:
    return planes_from_pixels(price_pixels(spark, sf_dir, side), side, side)


def running_pixels(spark: SparkSession, sf_dir: str, side: int = 32) -> DataFrame:
    """events: running total of value by event_id. Sums of slices first, then inside each slice: no task sees all rows."""
    size = side * side
    x = table(spark, sf_dir, "events").select("event_id", F.round(F.col("value") * 100).cast("long").alias("c"), F.floor(F.col("event_id") / size).cast("long").alias("s"))
    sums = x.groupBy("s").agg(F.sum("c").alias("t"))
    before = sums.select(F.col("s").alias("s2"), F.coalesce(F.sum("t").over(Window.orderBy("s").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("base"))
    inside = F.sum("c").over(Window.partitionBy("s").orderBy("event_id").rowsBetween(Window.unboundedPreceding, 0))
    x = x.withColumn("r", inside).join(before, F.col("s") == F.col("s2"))
    return key_pixels(x, "event_id", (F.col("r") + F.col("base")) / 100.0, side)


EVENT_TYPES = ("click", "error", "purchase", "signup", "view")


def user_hour_pixels(spark: SparkSession, sf_dir: str) -> DataFrame:
    """events: value by user, type, day of 2024-01 and hour."""
    x = table(spark, sf_dir, "events")
    channel = F.array_position(F.array(*[F.lit(t) for t in EVENT_TYPES]), F.col("event_type")).cast("int") - 1
    g = x.groupBy(F.col("user_id").alias("sample_id"), channel.alias("channel"), F.datediff(F.col("ts").cast("date"), F.lit("2024-01-01").cast("date")).alias("y"), F.hour("ts").alias("x"))
    return g.agg((F.sum(F.round(F.col("value") * 100).cast("long")) / 100.0).alias("value"))


def user_hour_maps(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rectangles of 30 days x 24 hours."""
    return planes_from_pixels(user_hour_pixels(spark, sf_dir), 30, 24)


def sweep_cube(spark: SparkSession, sf_dir: str, side: int, batch: int, channels: int = 3) -> DataFrame:
    """orders.o_totalprice as lines of `side` pixels by key (the last one filled from the first), repeated until `batch` samples of `channels` planes are full."""
    x = table(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice")
    have = x.count()
    lines = max(1, -(-have // side))
    copies = spark.range(-(-lines * side // max(1, have))).withColumnRenamed("id", "copy")  # 1, or 2 to fill the last line
    at = x.crossJoin(F.broadcast(copies)).select((F.col("copy") * have + F.col("o_orderkey")).alias("at"), "o_totalprice").filter(F.col("at") < lines * side)
    own = at.groupBy(F.floor(F.col("at") / side).alias("own")).agg(F.array_sort(F.collect_list(F.struct("at", "o_totalprice"))).alias("v"))
    own = own.select("own", F.transform("v", lambda s: s["o_totalprice"]).alias("v"))
    all_ = spark.range(batch * channels * side).select(F.col("id").alias("line"), (F.col("id") % lines).alias("of"))
    planes = all_.join(own, F.col("of") == F.col("own")).groupBy(F.floor(F.col("line") / side).alias("plane")).agg(F.array_sort(F.collect_list(F.struct("line", "v"))).alias("v"))
    return planes.select(F.floor(F.col("plane") / channels).cast("long").alias("sample_id"), (F.col("plane") % channels).cast("int").alias("channel"), F.lit(side).alias("h"), F.lit(side).alias("w"), F.flatten(F.transform("v", lambda s: s["v"])).alias("pixels"))


def normalised(planes: DataFrame, how: str = "minmax") -> DataFrame:
    """Pixels scaled per channel: to 0..1, or to mean 0 and deviation 1."""
    each = planes.select("channel", F.explode("pixels").alias("v")).groupBy(F.col("channel").alias("c")).agg(F.min("v").alias("lo"), F.max("v").alias("hi"), F.avg("v").alias("mean"), F.stddev_pop("v").alias("dev"))
    base, span = (F.col("lo"), F.col("hi") - F.col("lo")) if how == "minmax" else (F.col("mean"), F.col("dev"))
    x = planes.join(each, F.col("channel") == F.col("c"))
    return x.withColumn("base", base).withColumn("span", F.when(span > 0, span).otherwise(1.0)).withColumn("pixels", F.transform("pixels", lambda v: (v - F.col("base")) / F.col("span"))).select(*planes.columns)
