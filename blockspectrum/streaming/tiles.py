"""Streams of events as tiles: windows, assembly of 8 x 8 blocks with state, and codecs inside a micro-batch."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..functions.spec import CodecSpec
from ..operators.codec import roundtrip
from ..sources.scratch import own_folder, shared_dir


def event_stream(spark: SparkSession, sf_dir: str, files_each: int = 1) -> DataFrame:
    """The events table as a file stream, with a watermark on its time."""
    path = f"{sf_dir}/events.parquet"
    schema = spark.read.parquet(path).schema
    x = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_each).parquet(path if _is_folder(spark, path) else f"{sf_dir}/events*.parquet")
    return x.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", "1 hour")


def _is_folder(spark: SparkSession, path: str) -> bool:
    p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getFileStatus(p).isDirectory()


def run_to_table(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Runs over all that is there; results go to a table in the shared folder (complete and update modes: by batch, the last version wins)."""
    spark = stream.sparkSession
    at = own_folder(spark, "streams")
    if mode == "append":
        q = stream.writeStream.format("parquet").option("path", f"{at}/data").option("checkpointLocation", f"{at}/state").trigger(availableNow=True).start()
        q.awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{at}/data")

    def save(batch: DataFrame, number: int) -> None:
        batch.withColumn("batch", F.lit(number)).write.mode("append").parquet(f"{at}/data")

    q = stream.writeStream.outputMode(mode).foreachBatch(save).option("checkpointLocation", f"{at}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.parquet(f"{at}/data")


def replayed_late(windows: Callable[[DataFrame], DataFrame], spark: SparkSession, sf_dir: str) -> DataFrame:
    """Versions of window rows by run, when events arrive, the stream stops, and the same events arrive again for a stream restarted from its state."""
    at, events = own_folder(spark, "streams"), spark.read.parquet(f"{sf_dir}/events.parquet")

    def save(batch: DataFrame, number: int) -> None:
        batch.withColumn("batch", F.lit(number)).write.mode("append").parquet(f"{at}/data")

    for _ in range(2):
        events.write.mode("append").parquet(f"{at}/in")
        stream = windows(spark.readStream.schema(events.schema).parquet(f"{at}/in").withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", "1 hour"))
        stream.writeStream.outputMode("update").foreachBatch(save).option("checkpointLocation", f"{at}/state").trigger(availableNow=True).start().awaitTermination()
    return spark.read.parquet(f"{at}/data")


def cents(c: Column) -> Column:
    return F.round(c * 100).cast("long")


def tumbling(events: DataFrame, width: str = "1 day", slide: str | None = None) -> DataFrame:
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    x = events.groupBy(w, "event_type").agg(F.count("*").alias("n"), F.sum(cents(F.col("value"))).alias("cents"))
    return x.select(F.col("window.start").alias("start"), "event_type", "n", "cents")


def sessions(events: DataFrame, gap: str = "2 hours") -> DataFrame:
    x = events.groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n"))
    return x.select("user_id", F.col("session_window.start").alias("start"), "n")


def assembled(events: DataFrame) -> DataFrame:
    """8 x 8 tiles of each user's values in order of arrival: a tile leaves as soon as 64 cells are there; what is left when the watermark passes is filled with zeros."""

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        number, cells = state.get if state.exists else (0, [])
        cells = list(cells)
        if state.hasTimedOut:
            state.remove()
            if cells:
                yield pd.DataFrame({"user_id": [key[0]], "tile": [number], "filled": [len(cells)], "cells": [cells + [0.0] * (64 - len(cells))]})
            return
        rows = pd.concat(list(batches)).sort_values(["ts", "event_id"])
        cells += rows["value"].astype(float).tolist()
        out = []
        while len(cells) >= 64:
            out.append((key[0], number, 64, cells[:64]))
            cells, number = cells[64:], number + 1
        state.update((number, cells))
        state.setTimeoutTimestamp(max(int(rows["ts"].max().timestamp() * 1000), state.getCurrentWatermarkMs()) + 86_400_000)
        yield pd.DataFrame(out, columns=["user_id", "tile", "filled", "cells"])

    kind = events.schema["user_id"].dataType.simpleString()
    return events.select("user_id", "ts", "event_id", "value").groupBy("user_id").applyInPandasWithState(step, f"user_id {kind}, tile int, filled int, cells array<double>", "number int, cells array<double>", "append", GroupStateTimeout.EventTimeTimeout)


def coded_batches(tiles: DataFrame, spec: CodecSpec) -> DataFrame:
    """Every tile of a stream through encoding and decoding: the codec is a map, so it needs no state."""
    return roundtrip(tiles, spec)


def running_mean(tiles: DataFrame, spec: CodecSpec) -> tuple[np.ndarray, int]:
    """A training step for each micro-batch: the mean of the degraded tiles so far, kept on the driver."""
    total, n = np.zeros(spec.block**2), 0

    def learn(batch: DataFrame, number: int) -> None:
        nonlocal total, n
        row = roundtrip(batch, spec).agg(F.count("*"), *[F.sum(F.get("cells", F.lit(k))) for k in range(spec.block**2)]).first()
        if row[0]:
            total, n = total + np.array(row[1:], float), n + row[0]

    q = tiles.writeStream.foreachBatch(learn).option("checkpointLocation", f"{shared_dir(tiles.sparkSession)}/streams/{id(total)}-{np.random.default_rng().integers(1 << 60)}").trigger(availableNow=True).start()
    q.awaitTermination()
    return total / max(1, n), n
