"""Streams against their batch twins, and the kinds of user functions."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import functions as F

from ..functions import kernel, udf
from ..functions.spec import CodecSpec
from ..operators import codec
from ..plans import planner
from ..sources import raster
from ..streaming import tiles as S
from .codecs import tiles
from .registry import TILE_PX, decoded, query, rnd, tiles_with


def _latest(x, *keys):
    """The last version of each key in update or complete output."""
    cols = [c for c in x.columns if c not in (*keys, "batch")]
    return x.groupBy(*keys).agg(F.max_by(F.struct(*cols), "batch").alias("s")).select(*keys, "s.*")


@query("SELECT time_bucket(INTERVAL 1 DAY, ts, TIMESTAMP '2024-01-01') AS start, event_type, count(*) AS n, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS cents FROM events GROUP BY ALL")
def stream_tumbling_tiles(spark, d):
    return _latest(S.run_to_table(S.tumbling(S.event_stream(spark, d)), "update"), "start", "event_type")


@query("SELECT b - INTERVAL 6 HOUR * k AS start, event_type, count(*) AS n, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS cents FROM (SELECT *, time_bucket(INTERVAL 6 HOUR, ts, TIMESTAMP '2024-01-01') AS b FROM events) e, range(2) r(k) GROUP BY ALL")
def stream_sliding(spark, d):
    return _latest(S.run_to_table(S.tumbling(S.event_stream(spark, d), "12 hours", "6 hours"), "complete"), "start", "event_type")


@query("""WITH g AS (SELECT *, CASE WHEN ts - lag(ts) OVER w < INTERVAL 2 HOUR THEN 0 ELSE 1 END AS f FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
s AS (SELECT *, sum(f) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT user_id, count(*) AS sessions, CAST(sum(n) AS BIGINT) AS n FROM (SELECT user_id, k, count(*) AS n FROM s GROUP BY ALL) GROUP BY user_id""")
def stream_session(spark, d):
    x = S.run_to_table(S.sessions(S.event_stream(spark, d)), "complete")
    last = x.filter(F.col("batch") == F.lit(x.agg(F.max("batch")).first()[0]))
    return last.groupBy("user_id").agg(F.count("*").alias("sessions"), F.sum("n").alias("n"))


@query("SELECT event_type, count(DISTINCT event_id) AS n FROM events GROUP BY 1")
def stream_dedup(spark, d):
    e = S.event_stream(spark, d)
    twice = e.withColumn("copy", F.explode(F.array(F.lit(0), F.lit(1)))).drop("copy")
    return S.run_to_table(twice.dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "event_type")).groupBy("event_type").agg(F.count("*").alias("n"))


@query("SELECT event_type, count(*) AS n FROM events GROUP BY 1")
def stream_late_dropped(spark, d):
    """Without state no row is late, and the count says so; `stream_late_rows` has state and late rows."""
    return S.run_to_table(S.event_stream(spark, d).select("event_type")).groupBy("event_type").agg(F.count("*").alias("n"))


@query("""WITH w AS (SELECT event_type, time_bucket(INTERVAL 1 DAY, ts, TIMESTAMP '2024-01-01') + INTERVAL 1 DAY AS till, count(*) AS n FROM events GROUP BY ALL), m AS (SELECT max(ts) - INTERVAL 1 HOUR AS mark FROM events)
SELECT event_type, CAST(sum(2 * n) AS BIGINT) AS arrived, CAST(sum(CASE WHEN till <= mark THEN n ELSE 2 * n END) AS BIGINT) AS counted, CAST(sum(CASE WHEN till <= mark THEN n ELSE 0 END) AS BIGINT) AS dropped FROM w, m GROUP BY 1""")
def stream_late_rows(spark, d):
    """All events arrive a second time after the watermark has passed most days: state drops those of closed days, and counts the others twice."""
    late = S.replayed_late(S.tumbling, spark, d)
    counted = _latest(late, "start", "event_type").groupBy("event_type").agg(F.sum("n").alias("counted"))
    arrived = raster.table(spark, d, "events").groupBy("event_type").agg((F.count("*") * 2).alias("arrived"))
    return arrived.join(counted, "event_type").select("event_type", "arrived", "counted", (F.col("arrived") - F.col("counted")).alias("dropped"))


@query("WITH c AS (SELECT user_id, count(*) AS n FROM events GROUP BY 1) SELECT user_id, n // 64 AS tiles FROM c WHERE n >= 64")
def stream_stateful_tiles(spark, d):
    x = S.run_to_table(S.assembled(S.event_stream(spark, d)))
    return x.filter("filled = 64").groupBy("user_id").agg(F.count("*").alias("tiles"))


@query("SELECT v.w AS weight, count(*) AS n FROM events e JOIN (VALUES ('view', 1), ('click', 2), ('purchase', 3)) v(event_type, w) USING (event_type) GROUP BY 1")
def stream_static_join(spark, d):
    w = F.broadcast(spark.createDataFrame([("view", 1), ("click", 2), ("purchase", 3)], "event_type string, weight int"))
    return S.run_to_table(S.event_stream(spark, d).join(w, "event_type").select("weight")).groupBy("weight").agg(F.count("*").alias("n"))


@query("SELECT count(*) AS pairs FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'view' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 6 HOUR")
def stream_interval_join(spark, d):
    a = S.event_stream(spark, d).filter("event_type = 'view'").select(F.col("user_id").alias("u"), F.col("ts").alias("ats"))
    b = S.event_stream(spark, d).filter("event_type = 'purchase'").select("user_id", "ts")
    x = a.join(b, F.expr("u = user_id AND ts >= ats AND ts <= ats + INTERVAL 6 HOURS"))
    return S.run_to_table(x).agg(F.count("*").alias("pairs"))


def tile_stream(spark, d):
    path = f"{d}/embeddings.parquet"
    schema = spark.read.parquet(path).schema
    x = spark.readStream.schema(schema).parquet(path if S._is_folder(spark, path) else f"{d}/embeddings*.parquet")
    return x.select(F.col("vec_id").alias("sample_id"), F.col("embedding").cast("array<double>").alias("cells"))


@query(tiles_with(decoded("i < 4 AND j < 4")) + " SELECT sample_id, round(sum(v * v), 6) + 0.0 AS energy FROM dec GROUP BY 1")
def stream_roundtrip(spark, d):
    return S.run_to_table(S.coded_batches(tile_stream(spark, d), CodecSpec(keep=4)).select("sample_id", rnd(planner.energy(F.col("cells"))).alias("energy")))


@query(tiles_with(decoded("i < 4 AND j < 4")) + " SELECT y * 8 + x AS p, round(avg(v), 6) + 0.0 AS mean FROM dec GROUP BY 1")
def stream_training_step(spark, d):
    mean, _ = S.running_mean(tile_stream(spark, d), CodecSpec(keep=4))
    return spark.createDataFrame([(p, round(float(v), 6) + 0.0) for p, v in enumerate(mean)], "p long, mean double")


# ---- user functions ---------------------------------------------------------------------------------------------

_ENERGY4 = tiles_with() + " SELECT sample_id, round(sum(c * c), 6) + 0.0 AS energy FROM coef WHERE i < 4 AND j < 4 GROUP BY 1"
_LONG4 = tiles_with() + " SELECT sample_id, i, j, round(c, 6) + 0.0 AS coef FROM coef WHERE i < 4 AND j < 4"


@query(_ENERGY4)
def udf_pandas_encode(spark, d):
    return tiles(spark, d).select("sample_id", rnd(planner.energy(udf.pandas_codec(CodecSpec(keep=4))("cells"))).alias("energy"))


@query(_ENERGY4)
def udf_arrow_encode(spark, d):
    return tiles(spark, d).select("sample_id", rnd(planner.energy(udf.arrow_codec(CodecSpec(keep=4))("cells"))).alias("energy"))


@query(_ENERGY4)
def sql_function_codec(spark, d):
    udf.register(spark, CodecSpec(keep=4))
    tiles(spark, d).createOrReplaceTempView("blockspectrum_tiles")
    x = spark.sql("SELECT sample_id, bs_encode(cells) AS kept FROM blockspectrum_tiles")
    return x.select("sample_id", rnd(planner.energy(F.col("kept"))).alias("energy"))


@query(tiles_with(decoded("i < 4 AND j < 4")) + " SELECT label, round(10 * log10(1.0 / avg((p.v - d.v) * (p.v - d.v))), 4) + 0.0 AS psnr FROM px p JOIN dec d USING (sample_id, y, x) JOIN embeddings ON vec_id = sample_id GROUP BY 1")
def udaf_psnr(spark, d):
    x = codec.roundtrip(raster.vector_tiles(spark, d).withColumn("orig", F.col("cells")), CodecSpec(keep=4))
    y = x.select("label", F.inline(F.arrays_zip(F.col("orig").alias("a"), F.col("cells").alias("b"))))
    return y.groupBy("label").agg(udf.psnr_aggregate(1.0)("a", "b").alias("p")).select("label", rnd("p", 4).alias("psnr"))


def _unpacked(spark, d, function):
    codec.compress(tiles(spark, d), CodecSpec(keep=4)).createOrReplaceTempView("blockspectrum_packed")
    spark.udtf.register("bs_unpack", function)
    x = spark.sql("SELECT p.sample_id, u.i, u.j, u.coef FROM blockspectrum_packed p, LATERAL bs_unpack(p.kept) u")
    return x.select("sample_id", F.col("i").cast("long").alias("i"), F.col("j").cast("long").alias("j"), rnd("coef").alias("coef"))


@query(_LONG4)
def udtf_unpack(spark, d):
    return _unpacked(spark, d, udf.unpack_block(4))


@query(_LONG4)
def udtf_arrow_unpack(spark, d):
    codec.compress(tiles(spark, d), CodecSpec(keep=4)).select("sample_id", "kept").createOrReplaceTempView("blockspectrum_packed")
    spark.udtf.register("bs_unpack_table", udf.unpack_table_arrow(4))
    x = spark.sql("SELECT * FROM bs_unpack_table(TABLE(SELECT * FROM blockspectrum_packed))")
    return x.select("sample_id", F.col("i").cast("long").alias("i"), F.col("j").cast("long").alias("j"), rnd("coef").alias("coef"))


@query(f"WITH {TILE_PX} SELECT sample_id // 10 AS sample_id, round(sum(v), 5) + 0.0 AS total FROM px GROUP BY 1")
def grouped_arrow_plane(spark, d):
    """Planes put together from blocks by a grouped Arrow function: ten tiles side by side."""

    def build(table: pa.Table) -> pa.Table:
        order = np.argsort(table.column("bx").to_numpy())
        m = kernel.matrix_of(table.column("cells").combine_chunks())[order]
        plane = kernel.planes_of(np.pad(m, ((0, 10 - len(m)), (0, 0))), 8, 80, 8)
        return pa.table({"sample_id": table.column("plane").slice(0, 1), "pixels": kernel.lists_of(plane.reshape(1, -1))})

    x = tiles(spark, d).select(F.floor(F.col("sample_id") / 10).alias("plane"), (F.col("sample_id") % 10).alias("bx"), "cells")
    y = x.groupBy("plane").applyInArrow(build, "sample_id long, pixels array<double>")
    return y.select("sample_id", rnd(F.aggregate("pixels", F.lit(0.0), lambda a, v: a + v), 5).alias("total"))
