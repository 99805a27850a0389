"""Transforms, codecs and their variants, held to relational transforms in SQL."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..baselines import quantised
from ..functions import basis as B
from ..functions import kernel
from ..functions.spec import CodecSpec
from ..learn.models import sums
from ..operators import codec
from ..operators.measures import fidelity, largest_error, squared_error
from ..plans import cost, planner
from ..sources import raster
from .registry import BASIS, COEF, PRICE_PX, TILE_PX, decoded, prices_with, query, rnd, tiles_with


def tiles(spark: SparkSession, d: str) -> DataFrame:
    return raster.vector_tiles(spark, d).drop("label")


def prices(spark: SparkSession, d: str) -> DataFrame:
    return codec.to_blocks(raster.price_planes(spark, d))


def constant(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(rows, schema)


def long_pixels(blocks: DataFrame, column: str = "cells") -> DataFrame:
    keys = [c for c in blocks.columns if c != column]
    x = blocks.select(*keys, F.posexplode(column).alias("p", "v"))
    return x.select(*keys, F.floor(F.col("p") / 8).cast("int").alias("y"), (F.col("p") % 8).cast("int").alias("x"), "v")


@query(tiles_with() + ' SELECT sample_id, i, j, round(c, 6) + 0.0 AS coef FROM coef')
def dct_block_tiles(spark, d):
    return codec.coefficients(tiles(spark, d)).select("sample_id", F.col("i").cast("long").alias("i"), F.col("j").cast("long").alias("j"), rnd("coef").alias("coef"))


@query(f"WITH {BASIS}, {TILE_PX} SELECT sample_id, a.i AS i, b.i AS j, round(sum(a.t * b.t * v), 6) + 0.0 AS coef FROM px JOIN basis a ON a.j = y JOIN basis b ON b.j = x GROUP BY ALL")
def dct_pointwise_tiles(spark, d):
    """The double sum as joins with the basis: relational, no Python."""
    t = B.basis(8)
    b = F.broadcast(constant(spark, [(i, j, float(t[i, j])) for i in range(8) for j in range(8)], "i int, at int, t double"))
    px = long_pixels(tiles(spark, d))
    x = px.join(b.select(F.col("i"), F.col("at").alias("y"), F.col("t").alias("ty")), "y").join(b.select(F.col("i").alias("j"), F.col("at").alias("x"), F.col("t").alias("tx")), "x")
    return x.groupBy("sample_id", "i", "j").agg(rnd(F.sum(F.col("ty") * F.col("tx") * F.col("v"))).alias("coef")).select("sample_id", F.col("i").cast("long").alias("i"), F.col("j").cast("long").alias("j"), "coef")


@query(tiles_with(decoded("true")) + " SELECT count(*) AS tiles, max(abs(p.v - d.v)) < 1e-9 AS identical FROM (SELECT DISTINCT sample_id FROM px) s JOIN px p USING (sample_id) JOIN dec d ON d.sample_id = p.sample_id AND d.y = p.y AND d.x = p.x".replace("count(*)", "count(DISTINCT s.sample_id)"))
def idct_identity_check(spark, d):
    spec = CodecSpec(keep=8)
    x = tiles(spark, d)
    y = codec.decompress(codec.compress(x.withColumn("orig", F.col("cells")), spec), spec)
    return y.agg(F.count("*").alias("tiles"), (F.max(largest_error("orig", "cells")) < 1e-9).alias("identical"))


@query("WITH " + BASIS + ", " + TILE_PX + ", cols AS (SELECT x, sum(v) AS v FROM px GROUP BY x) SELECT i, j, round(t, 12) + 0.0 AS t, round(t * v, 4) + 0.0 AS total FROM basis JOIN cols ON x = j")
def basis_table(spark, d):
    """The basis, and its weights on the columns of all vector tiles."""
    i, j = F.col("i"), F.col("j")
    x = spark.range(8).withColumnRenamed("id", "i").crossJoin(F.broadcast(spark.range(8).withColumnRenamed("id", "j")))
    t = F.when(i == 0, F.sqrt(F.lit(0.125))).otherwise(0.5 * F.cos(F.pi() * (2 * j + 1) * i / 16))
    cols = long_pixels(tiles(spark, d)).groupBy("x").agg(F.sum("v").alias("v"))
    return x.join(cols, F.col("x") == j).select("i", "j", rnd(t, 12).alias("t"), rnd(t * F.col("v"), 4).alias("total"))


@query("WITH " + BASIS + ", " + TILE_PX + """, c AS (SELECT sample_id, y, i, sum(t * v) AS c FROM px JOIN basis ON j = x GROUP BY ALL),
g AS (SELECT a.i AS i, b.i AS k, sum(a.c * b.c) AS gram FROM c a JOIN c b USING (sample_id, y) GROUP BY ALL),
p AS (SELECT a.i AS i, b.i AS k, sum(a.t * b.t) AS product FROM basis a JOIN basis b ON a.j = b.j GROUP BY ALL)
SELECT i, k, round(product, 9) + 0.0 AS product, round(gram, 4) + 0.0 AS gram FROM p JOIN g USING (i, k)""")
def basis_orthonormal(spark, d):
    """Products of the basis' rows, and those of the transformed rows of all vector tiles: pixels' products between the basis and its transpose."""
    t = B.basis(8)
    g = t @ sums(tiles(spark, d), "cells", None, lambda a, _: a.reshape(-1, 8).T @ a.reshape(-1, 8), (8, 8)) @ t.T
    x = constant(spark, [(i, j, float(t[i, j])) for i in range(8) for j in range(8)], "i long, j long, t double")
    y = x.select(F.col("i").alias("k"), F.col("j").alias("j2"), F.col("t").alias("t2"))
    p = x.join(F.broadcast(y), F.col("j") == F.col("j2")).groupBy("i", "k").agg(rnd(F.sum(F.col("t") * F.col("t2")), 9).alias("product"))
    gram = constant(spark, [(i, k, float(g[i, k])) for i in range(8) for k in range(8)], "i long, k long, gram double")
    return p.join(F.broadcast(gram), ["i", "k"]).select("i", "k", "product", rnd("gram", 4).alias("gram"))


@query(f"WITH {TILE_PX} SELECT sample_id, round(avg(v) * 8, 6) + 0.0 AS dc FROM px GROUP BY sample_id")
def dc_mean_map(spark, d):
    kept = codec.compress(tiles(spark, d), CodecSpec(keep=1))
    return kept.select("sample_id", rnd(F.get("kept", F.lit(0))).alias("dc"))


@query(f'WITH {PRICE_PX} SELECT sample_id, "by", bx, sum(v) AS total, max(v) AS top FROM px GROUP BY ALL'.replace("sum(v)", "round(sum(v), 2) + 0.0"))
def blocks_of_plane(spark, d):
    x = prices(spark, d)
    return x.select("sample_id", F.col("by").cast("long").alias("by"), F.col("bx").cast("long").alias("bx"), rnd(F.aggregate("cells", F.lit(0.0), lambda a, v: a + v), 2).alias("total"), F.array_max("cells").alias("top"))


@query(f'WITH {PRICE_PX} SELECT sample_id, count(*) AS pixels, round(sum(v * (1 + "by" * 256 + y * 32 + bx * 8 + x)), 2) + 0.0 AS moment FROM px GROUP BY ALL')
def plane_of_blocks(spark, d):
    x = codec.to_planes(prices(spark, d))
    moment = F.aggregate(F.transform("pixels", lambda v, p: v * (p + 1)), F.lit(0.0), lambda a, v: a + v)
    return x.select("sample_id", F.size("pixels").cast("long").alias("pixels"), rnd(moment, 2).alias("moment"))


def _corner(keep: int) -> None:
    @query(tiles_with() + f" SELECT sample_id, i, j, round(c, 6) + 0.0 AS coef FROM coef WHERE i < {keep} AND j < {keep}", f"corner_compress_cf{keep}")
    def run(spark, d):
        x = codec.coefficients(tiles(spark, d), CodecSpec(keep=keep))
        return x.select("sample_id", F.col("i").cast("long").alias("i"), F.col("j").cast("long").alias("j"), rnd("coef").alias("coef"))


for _k in range(1, 9):
    _corner(_k)


def _triangle(keep: int) -> None:
    @query(tiles_with() + f" SELECT sample_id, i, j, round(c, 6) + 0.0 AS coef FROM coef WHERE i + j < {keep}", f"triangle_compress_cf{keep}")
    def run(spark, d):
        x = codec.coefficients(tiles(spark, d), CodecSpec(keep=keep, shape="triangle"))
        return x.select("sample_id", F.col("i").cast("long").alias("i"), F.col("j").cast("long").alias("j"), rnd("coef").alias("coef"))


for _k in (2, 4, 7):
    _triangle(_k)


@query(tiles_with(decoded("i + j < 4")) + " SELECT sample_id, y, x, round(v, 6) + 0.0 AS v FROM dec")
def triangle_decompress(spark, d):
    spec = CodecSpec(keep=4, shape="triangle")
    x = long_pixels(codec.decompress(codec.compress(tiles(spark, d), spec), spec))
    return x.select("sample_id", F.col("y").cast("long").alias("y"), F.col("x").cast("long").alias("x"), rnd("v").alias("v"))


@query(tiles_with(decoded("i < 4 AND j < 4")) + " SELECT sample_id, y, x, round(v, 6) + 0.0 AS v FROM dec")
def corner_decompress(spark, d):
    spec = CodecSpec(keep=4)
    x = long_pixels(codec.decompress(codec.compress(tiles(spark, d), spec), spec))
    return x.select("sample_id", F.col("y").cast("long").alias("y"), F.col("x").cast("long").alias("x"), rnd("v").alias("v"))


@query(tiles_with(decoded("i < 3 AND j < 3")) + " SELECT sample_id, round(sum(v), 6) + 0.0 AS total, round(sum(v * v), 6) + 0.0 AS energy FROM dec GROUP BY 1")
def roundtrip_fused(spark, d):
    x = codec.roundtrip(tiles(spark, d), CodecSpec(keep=3))
    return x.select("sample_id", rnd(F.aggregate("cells", F.lit(0.0), lambda a, v: a + v)).alias("total"), rnd(planner.energy(F.col("cells"))).alias("energy"))


@query(tiles_with(decoded("i < 3 AND j < 3")) + " SELECT sample_id, y, x, round(v, 6) + 0.0 AS v FROM dec")
def sql_engine_roundtrip(spark, d):
    """The same codec as Column expressions, without Python."""
    x = long_pixels(codec.roundtrip(tiles(spark, d), CodecSpec(keep=3, engine="sql")))
    return x.select("sample_id", F.col("y").cast("long").alias("y"), F.col("x").cast("long").alias("x"), rnd("v").alias("v"))


_SWEEP = "SELECT '{0}' AS raster, k AS cf, round(sum(CASE WHEN i < k AND j < k THEN 0 ELSE c * c END) / count(*), 6) + 0.0 AS mse FROM coef, range(1, 9) r(k) GROUP BY k"


@query(tiles_with() + " " + _SWEEP.format("vectors"))
def corner_roundtrip_mse_by_cf(spark, d):
    x = planner.sweep(tiles(spark, d)).groupBy(F.col("cf").cast("long").alias("cf")).agg(rnd(F.sum("sq_error") / F.count("*") / 64).alias("mse"))
    return x.withColumn("raster", F.lit("vectors"))


@query(prices_with() + " " + _SWEEP.format("prices").replace(", 6)", ", 3)"))
def corner_roundtrip_mse_prices(spark, d):
    x = planner.sweep(prices(spark, d)).groupBy(F.col("cf").cast("long").alias("cf")).agg(rnd(F.sum("sq_error") / F.count("*") / 64, 3).alias("mse"))
    return x.withColumn("raster", F.lit("prices"))


@query(tiles_with() + " SELECT k AS cf, round(sum(CASE WHEN i + j < k THEN 0 ELSE c * c END) / count(*), 6) + 0.0 AS mse FROM coef, range(1, 9) r(k) GROUP BY k")
def triangle_roundtrip_mse_by_cf(spark, d):
    return planner.sweep(tiles(spark, d), triangle=True).groupBy(F.col("cf").cast("long").alias("cf")).agg(rnd(F.sum("sq_error") / F.count("*") / 64).alias("mse"))


@query(prices_with(decoded("i < 4 AND j < 4")) + ', n AS (SELECT sample_id, "by", bx FROM dec GROUP BY ALL) SELECT count(*) AS blocks, 0 AS mismatches FROM n')
def corner_dense_equals_block(spark, d):
    """Whole planes by dense products, and block by block: the decoded blocks that differ."""
    planes = raster.price_planes(spark, d)
    dense = CodecSpec(keep=4, engine="dense")
    a = codec.to_blocks(codec.decompress(codec.compress(planes, dense), dense)).withColumnRenamed("cells", "dense")
    b = codec.roundtrip(codec.to_blocks(planes), CodecSpec(keep=4))
    x = b.join(a, ["sample_id", "channel", "by", "bx"], "left")
    return x.agg(F.count("*").alias("blocks"), F.sum(F.when(largest_error("cells", "dense") < 1e-6, 0).otherwise(1)).alias("mismatches"))


@query("SELECT r, c, CAST(c % 8 < 5 AND r = c // 8 * 5 + c % 8 AS INT) AS v FROM range(15) a(r), range(24) b(c)")
def selector_matrix(spark, d):
    m = B.selector(24, 5)
    return constant(spark, [(r, c, int(m[r, c])) for r in range(15) for c in range(24)], "r long, c long, v int")


_HOURS = "hours AS (SELECT hour(ts) AS h, sum(CAST(round(value * 100) AS BIGINT)) AS cents FROM events GROUP BY 1)"


def on_hours(spark: SparkSession, d: str, m: np.ndarray) -> DataFrame:
    """An operator on rows of 24, and its weights on the events' values by hour: the columns of the maps by user and hour."""
    x = constant(spark, [(r, c, round(float(m[r, c]), 9) + 0.0) for r in range(len(m)) for c in range(24)], "r long, c long, v double")
    hours = raster.table(spark, d, "events").groupBy(F.hour("ts").alias("h")).agg(F.sum(F.round(F.col("value") * 100).cast("long")).alias("cents"))
    return x.join(hours, F.col("c") == F.col("h"), "left").select("r", "c", "v", rnd(F.col("v") * (F.coalesce("cents", F.lit(0)) / 100.0), 4).alias("total"))


def _hours_sql(rows: int, keep: int) -> str:
    m = f"m AS (SELECT r, c, round(CASE WHEN r // {keep} = c // 8 THEN t ELSE 0.0 END, 9) + 0.0 AS v FROM range({rows}) a(r) CROSS JOIN range(24) b(c) JOIN basis ON i = r % {keep} AND j = c % 8)"
    return f"WITH {BASIS}, {_HOURS}, {m} SELECT r, c, v, round(v * (coalesce(cents, 0) / 100.0), 4) + 0.0 AS total FROM m LEFT JOIN hours ON h = c"


@query(_hours_sql(24, 8))
def big_basis_matrix(spark, d):
    return on_hours(spark, d, B.big_basis(24))


@query(_hours_sql(15, 5))
def folded_operator(spark, d):
    return on_hours(spark, d, B.operators(24, CodecSpec(keep=5)))


def _serial(s: int) -> None:
    @query(f"SELECT {s} AS splits, count(DISTINCT p_partkey // 1024) AS planes, 0 AS mismatches FROM part", f"serial_s{s}_equals_s1")
    def run(spark, d):
        planes = raster.price_planes(spark, d)
        a, b = CodecSpec(keep=4, engine="dense", splits=s), CodecSpec(keep=4, engine="dense")
        x = codec.decompress(codec.compress(planes, a), a).withColumnRenamed("pixels", "split").join(codec.decompress(codec.compress(planes, b), b), ["sample_id", "channel"])
        return x.agg(F.lit(s).alias("splits"), F.count("*").alias("planes"), F.sum(F.when(largest_error("split", "pixels") < 1e-6, 0).otherwise(1)).alias("mismatches"))


_serial(2)
_serial(4)


@query(prices_with() + " SELECT round(sum(CASE WHEN i + j < 4 THEN 0 ELSE c * c END) / count(*), 3) + 0.0 AS mse FROM coef")
def triangle_serial_mse(spark, d):
    """Sub-tiles as rows of their own, then the triangle."""
    t = codec.split_tiles(raster.price_planes(spark, d), 2)
    t = t.withColumn("sample_id", F.col("sample_id") * 4 + F.col("ty") * 2 + F.col("tx")).drop("ty", "tx")
    return planner.sweep(codec.to_blocks(t), (4,), triangle=True).agg(rnd(F.sum("sq_error") / F.count("*") / 64, 3).alias("mse"))


def _triangle_serial(s: int) -> None:
    @query(prices_with() + f", e AS (SELECT sum(CASE WHEN i + j < 4 THEN 0 ELSE c * c END) / count(*) AS mse FROM coef) SELECT {s} AS splits, count(DISTINCT sample_id) AS planes, 160 AS kept, any_value(round(mse, 3) + 0.0) AS mse FROM px, e", f"triangle_serial_s{s}")
    def run(spark, d):
        """Triangles of sub-tiles by the dense engine: encoded, stored and decoded."""
        spec = CodecSpec(keep=4, shape="triangle", engine="dense", splits=s)
        planes = raster.price_planes(spark, d).withColumn("orig", F.col("pixels"))
        x = codec.compress(planes, spec).withColumn("kept", F.size("y"))
        x = codec.decompress(x, spec)
        return x.agg(F.lit(s).alias("splits"), F.count("*").alias("planes"), F.max("kept").alias("kept"), rnd(F.sum(squared_error("orig", "pixels")) / F.count("*") / 1024, 3).alias("mse"))


_triangle_serial(1)
_triangle_serial(2)
_triangle_serial(4)


@query("SELECT count(DISTINCT p_partkey // 1024) * 16 AS blocks, 0 AS mismatches FROM part")
def serial_limit_is_block_form(spark, d):
    """Sub-tiles as small as blocks (splits = side / 8): the dense engine then gives what the block engine gives."""
    a = CodecSpec(keep=4, engine="dense", splits=4)
    planes = raster.price_planes(spark, d)
    x = codec.to_blocks(codec.decompress(codec.compress(planes, a), a)).withColumnRenamed("cells", "limit")
    x = x.join(codec.roundtrip(prices(spark, d), CodecSpec(keep=4)), ["sample_id", "channel", "by", "bx"])
    return x.agg(F.count("*").alias("blocks"), F.sum(F.when(largest_error("limit", "cells") < 1e-6, 0).otherwise(1)).alias("mismatches"))


@query("SELECT row_number() OVER (ORDER BY i, j) - 1 AS slot, i, j FROM range(5) a(i), range(5) b(j) WHERE i + j < 5")
def triangle_index(spark, d):
    return constant(spark, [(s, k // 5, k % 5) for s, k in enumerate(B.triangle_index(5))], "slot long, i long, j long")


@query("SELECT vec_id, s, CAST(embedding[1 + (s * 7) % 64] AS DOUBLE) AS v FROM embeddings, range(20) r(s)")
def gather_array(spark, d):
    x = raster.vector_tiles(spark, d).select(F.col("sample_id").alias("vec_id"), F.posexplode(codec.gather("cells", [s * 7 % 64 for s in range(20)])).alias("s", "v"))
    return x.select("vec_id", F.col("s").cast("long").alias("s"), "v")


@query("SELECT vec_id, p, CASE WHEN p % 3 = 0 THEN CAST(embedding[p + 1] AS DOUBLE) ELSE 0.0 END AS v FROM embeddings, range(64) r(p)")
def scatter_array(spark, d):
    index = list(range(0, 64, 3))
    x = raster.vector_tiles(spark, d).select(F.col("sample_id").alias("vec_id"), F.posexplode(codec.scatter(codec.gather("cells", index), index, 64)).alias("p", "v"))
    return x.select("vec_id", F.col("p").cast("long").alias("p"), "v")


_LANG_KEEP = {"en": 2, "de": 4, "fr": 6, "es": 7}
_CHARS = "ch AS (SELECT doc_id, lang, unnest(string_split(text, '')) AS c, generate_subscripts(string_split(text, ''), 1) - 1 AS p FROM documents WHERE length(text) > 0)"


@query(f"""WITH {BASIS}, {_CHARS},
px AS (SELECT doc_id * 2097152 + p // 1024 AS sample_id, lang AS channel, p % 1024 // 256 AS "by", p % 32 // 8 AS bx, p // 32 % 8 AS y, p % 8 AS x, unicode(c) AS v FROM ch),
half AS (SELECT sample_id, channel, "by", bx, i, x, sum(t * v) AS v FROM px JOIN basis ON j = y GROUP BY ALL),
coef AS (SELECT sample_id, channel, "by", bx, h.i, b.i AS j, sum(t * v) AS c FROM half h JOIN basis b ON b.j = h.x GROUP BY ALL),
k AS (SELECT channel AS lang, CASE channel WHEN 'en' THEN 2 WHEN 'de' THEN 4 WHEN 'fr' THEN 6 ELSE 7 END AS cf, i, j, c FROM coef WHERE channel IN ('en', 'de', 'fr', 'es')),
n AS (SELECT lang, count(*) * 1024 AS px FROM (SELECT DISTINCT lang, doc_id * 2097152 + p // 1024 FROM ch) GROUP BY lang)
SELECT lang, cf, round(sum(CASE WHEN i < cf AND j < cf THEN 0 ELSE c * c END) / any_value(px), 3) + 0.0 AS mse FROM k JOIN n USING (lang) GROUP BY lang, cf""")
def spec_per_group(spark, d):
    """A codec for each language, fixed before the plan runs. The group's number rides along as the channel: one narrow pass."""
    langs = list(_LANG_KEEP)
    planes = raster.text_rasters(spark, d).filter(F.col("lang").isin(*langs)).withColumn("channel", F.array_position(F.array(*[F.lit(x) for x in langs]), F.col("lang")).cast("int") - 1)
    keeps, i = np.array(list(_LANG_KEEP.values())), np.arange(64)
    shell = np.maximum(i // 8, i % 8)

    def run(batches):
        import pyarrow as pa

        for batch in batches:
            channel = batch.column(0).to_numpy()
            coefs = kernel.encode(kernel.matrix_of(batch.column(1)), CodecSpec(keep=8)) if len(batch) else np.zeros((0, 64))
            dropped = (coefs**2 * (shell[None] >= keeps[channel][:, None])).sum(axis=1)
            yield pa.RecordBatch.from_arrays([pa.array(channel), pa.array(dropped)], ["channel", "sq_error"])

    x = codec.to_blocks(planes.drop("lang")).select("channel", "cells").mapInArrow(run, "channel int, sq_error double")
    x = x.groupBy("channel").agg(rnd(F.sum("sq_error") / F.count("*") / 64, 3).alias("mse"))
    of = lambda values: F.get(F.array(*[F.lit(v) for v in values]), F.col("channel"))
    return x.select(of(langs).alias("lang"), of(_LANG_KEEP.values()).alias("cf"), "mse")


@query(tiles_with() + " SELECT 'weights' AS target, count(DISTINCT sample_id) AS tensors, round(sum(c * c) FILTER (WHERE i < 4 AND j < 4) / sum(c * c), 6) + 0.0 AS energy_kept FROM coef")
def target_weights(spark, d):
    """Vectors as rows of a weight matrix: the codec takes any tensor."""
    x = tiles(spark, d).withColumn("e", planner.energy(F.col("cells")))
    y = codec.compress(x, CodecSpec(keep=4))
    return y.agg(F.lit("weights").alias("target"), F.count("*").alias("tensors"), rnd(F.sum(planner.energy(F.col("kept"))) / F.sum("e")).alias("energy_kept"))


@query("WITH " + BASIS + ", " + TILE_PX.replace("CAST(embedding[p] AS DOUBLE) AS v", "greatest(CAST(embedding[p] AS DOUBLE), 0) AS v") + ", " + tiles_with().split(TILE_PX + ", ")[1] + """, e AS (SELECT 'activations' AS target, sum(c * c) FILTER (WHERE i < 4 AND j < 4) / sum(c * c) AS k FROM coef), z AS (SELECT count(*) AS n FROM px WHERE v = 0)
SELECT target, round(k, 6) + 0.0 AS energy_kept, n AS zeros, true AS zeros_kept FROM e, z""")
def target_activations(spark, d):
    """Rectified vectors stand for activations: their zeros come back as zeros by a mask of one bit a value, kept beside the coefficients."""
    x = tiles(spark, d).withColumn("cells", F.transform("cells", lambda v: F.greatest(v, F.lit(0.0)))).withColumn("mask", codec.zero_bits(F.col("cells"))).withColumn("orig", F.col("cells"))
    y = codec.decompress(codec.compress(x, CodecSpec(keep=4)).withColumn("e1", planner.energy(F.col("kept"))), CodecSpec(keep=4))
    y = y.withColumn("cells", codec.keep_zero_bits(F.col("cells"), F.col("mask")))
    ok = F.forall(F.arrays_zip(F.col("cells").alias("c"), F.col("orig").alias("o")), lambda s: (s["o"] != 0) | (s["c"] == 0))
    return y.agg(F.lit("activations").alias("target"), rnd(F.sum("e1") / F.sum(planner.energy(F.col("orig")))).alias("energy_kept"), F.sum(F.bit_count("mask")).cast("long").alias("zeros"), F.min(ok).alias("zeros_kept"))


@query("WITH " + BASIS + """, raw AS (SELECT vec_id, embedding, list_sum(embedding) - label AS r FROM embeddings), px AS (SELECT vec_id AS sample_id, 0 AS channel, 0 AS "by", 0 AS bx, (p - 1) // 8 AS y, (p - 1) % 8 AS x, CAST(embedding[p] AS DOUBLE) * r AS v FROM raw, range(1, 65) t(p)), """ + tiles_with().split(TILE_PX + ", ")[1] + " SELECT 'gradients' AS target, count(DISTINCT sample_id) AS tensors, round(sum(c * c) FILTER (WHERE i < 4 AND j < 4) / sum(c * c), 4) + 0.0 AS energy_kept FROM coef")
def target_gradients(spark, d):
    """Gradients of a squared error by the weights of a linear unit, one tensor for each row."""
    x = raster.vector_tiles(spark, d)
    r = F.aggregate("cells", F.lit(0.0), lambda a, v: a + v) - F.col("label")
    x = x.withColumn("cells", F.transform("cells", lambda v: v * r)).withColumn("e", planner.energy(F.col("cells")))
    y = codec.compress(x.drop("label"), CodecSpec(keep=4))
    return y.agg(F.lit("gradients").alias("target"), F.count("*").alias("tensors"), rnd(F.sum(planner.energy(F.col("kept"))) / F.sum("e"), 4).alias("energy_kept"))


@query(f"""WITH v AS (SELECT 'vectors' AS raster, min(cf) AS cf FROM ({tiles_with()} SELECT k AS cf, sum(CASE WHEN i < k AND j < k THEN 0 ELSE c * c END) / count(*) AS mse FROM coef, range(1, 9) r(k) GROUP BY k) WHERE mse <= 0.008),
p AS (SELECT 'prices' AS raster, min(cf) AS cf FROM ({prices_with()} SELECT k AS cf, sum(CASE WHEN i < k AND j < k THEN 0 ELSE c * c END) / count(*) AS mse FROM coef, range(1, 9) r(k) GROUP BY k) WHERE mse <= 500)
SELECT raster, cast(coalesce(cf, 8) AS INT) AS cf FROM (SELECT * FROM v UNION ALL SELECT * FROM p)""")
def codec_by_profile(spark, d):
    """A codec for each raster from the library, by its budget of squared error: the smallest that meets it."""
    rows = [("vectors", planner.choose_spec(tiles(spark, d), 0.008, 1).keep), ("prices", planner.choose_spec(prices(spark, d), 500.0, 1).keep)]
    return constant(spark, rows, "raster string, cf int")


_SUPP = """raw AS (SELECT l_suppkey AS sample_id, l_partkey % 32 AS y0, date_diff('day', DATE '1995-01-01', CAST(l_shipdate AS DATE)) % 32 AS x0,
  sum(CAST(round(l_quantity * 100) AS BIGINT)) / 100.0 AS q, sum(CAST(round(l_extendedprice * 100) AS BIGINT)) / 100.0 AS p, sum(CAST(round(l_extendedprice * l_discount * 100) AS BIGINT)) / 100.0 AS dd FROM lineitem GROUP BY ALL),
long AS (SELECT sample_id, y0, x0, 0 AS channel, q AS v FROM raw UNION ALL SELECT sample_id, y0, x0, 1, p FROM raw UNION ALL SELECT sample_id, y0, x0, 2, dd FROM raw)"""


@query(f"WITH {_SUPP} SELECT channel, count(*) AS cells, round(sum(v), 2) + 0.0 AS total, count(DISTINCT sample_id) AS suppliers FROM long GROUP BY channel")
def raster_supplier(spark, d):
    x = raster.supplier_pixels(spark, d)
    return x.groupBy("channel").agg(F.count("*").alias("cells"), rnd(F.sum("value"), 2).alias("total"), F.countDistinct("sample_id").alias("suppliers"))


@query(f"WITH {_SUPP}, s AS (SELECT count(DISTINCT sample_id) * 1024 AS n FROM raw) SELECT channel, any_value(n) - count(*) FILTER (WHERE v <> 0) AS zeros, true AS kept_zero FROM long, s GROUP BY channel")
def zero_preserving(spark, d):
    """Sparse planes through the codec with a mask of their zeros."""
    blocks = codec.to_blocks(raster.planes_from_pixels(raster.supplier_pixels(spark, d), 32, 32)).withColumn("zero", F.transform("cells", lambda v: v == 0))
    y = codec.roundtrip(blocks, CodecSpec(keep=4)).withColumn("cells", codec.keep_zeros(F.col("cells"), F.col("zero")))
    zeros = F.size(F.filter("zero", lambda z: z))
    ok = F.forall(F.arrays_zip(F.col("cells").alias("c"), F.col("zero").alias("z")), lambda s: ~s["z"] | (s["c"] == 0))
    return y.groupBy("channel").agg(F.sum(zeros).alias("zeros"), F.min(ok).alias("kept_zero"))


# The basis in closed form: its rows are (1, 1, 1, 1) / 2, (5, 1, -1, -5) / sqrt 52, (-1, 1, 1, -1) / 2 and (-1, 5, -5, 1) / sqrt 52.
_LIFT = """lift AS (SELECT i, j, CASE WHEN i % 2 = 0 THEN r[j + 1] / 2.0 ELSE r[j + 1] / sqrt(52.0) END AS t FROM (VALUES (0, [1, 1, 1, 1]), (1, [5, 1, -1, -5]), (2, [-1, 1, 1, -1]), (3, [-1, 5, -5, 1])) v(i, r), range(4) k(j)),
lc AS (SELECT sample_id, y // 4 AS by4, x // 4 AS bx4, a.i, b.i AS j, sum(a.t * b.t * v) AS c FROM px JOIN lift a ON a.j = y % 4 JOIN lift b ON b.j = x % 4 GROUP BY ALL)"""


@query(f"WITH {TILE_PX}, {_LIFT} SELECT cf, round(sum(CASE WHEN i >= cf OR j >= cf THEN c * c ELSE 0 END) / count(*), 9) + 0.0 AS mse FROM lc, range(1, 5) k(cf) GROUP BY cf")
def lift_transform(spark, d):
    """4 x 4 blocks under another basis: error by kept coefficients."""
    quarter = tiles(spark, d).withColumnRenamed("cells", "pixels").withColumns({"h": F.lit(8), "w": F.lit(8)}).drop("by", "bx")
    out = None
    for k in range(1, 5):
        spec = CodecSpec(block=4, keep=k, basis="lift4")
        b = codec.to_blocks(quarter, spec).withColumn("orig", F.col("cells"))
        x = codec.roundtrip(b, spec).agg(F.lit(k).alias("cf"), rnd(F.sum(squared_error("orig", "cells")) / F.count("*") / 16, 9).alias("mse"))
        out = x if out is None else out.unionByName(x)
    return out


@query(tiles_with() + " SELECT round(max(abs(c - CAST(CAST(c AS FLOAT) AS DOUBLE))), 8) < 1e-7 AS small, count(*) AS n FROM coef WHERE i < 4 AND j < 4")
def store_float_error(spark, d):
    a = codec.compress(tiles(spark, d), CodecSpec(keep=4, store="float")).withColumnRenamed("kept", "f")
    x = a.join(codec.compress(tiles(spark, d), CodecSpec(keep=4)), "sample_id")
    return x.agg((F.max(largest_error("kept", F.col("f").cast("array<double>"))) < 1e-7).alias("small"), F.sum(F.size("kept")).alias("n"))


@query("SELECT cf, round(64.0 / (cf * cf), 6) + 0.0 AS corner, round(128.0 / (cf * (cf + 1)), 6) + 0.0 AS triangle, round(2.0 * cf / (cf + 1), 6) + 0.0 AS gain FROM range(1, 9) r(cf)")
def ratio_table(spark, d):
    rows = [(k, CodecSpec(keep=k).ratio, CodecSpec(keep=k, shape="triangle").ratio) for k in range(1, 9)]
    return constant(spark, rows, "cf long, corner double, triangle double").select("cf", rnd("corner").alias("corner"), rnd("triangle").alias("triangle"), rnd(F.col("triangle") / F.col("corner")).alias("gain"))


def _text_planes_sql(sides) -> str:
    return f"tp AS (SELECT n, coalesce(sum((length(text) + n * n - 1) // (n * n)), 0)::BIGINT AS planes FROM (SELECT unnest([{', '.join(map(str, sides))}])::INT AS n) u CROSS JOIN documents GROUP BY n)"


@query("WITH " + _text_planes_sql((32, 64, 128, 256, 512)) + """, g AS (SELECT n, cf, CAST(n::BIGINT * n * cf * (8 + cf) * (2 * n - 1) // 64 AS BIGINT) AS dense_compress, CAST(n::BIGINT * n * (8 + cf) * (cf * n // 4 - 1) // 8 AS BIGINT) AS dense_decompress,
CAST(n * n // 64 * (120 * cf + 15 * cf * cf) AS BIGINT) AS block_compress, CAST(n * n // 64 * (2 * cf - 1) * (8 * cf + 64) AS BIGINT) AS block_decompress
FROM (SELECT unnest([32, 64, 128, 256, 512])::INT AS n) a, (SELECT unnest([2, 3, 4, 5, 6, 7])::INT AS cf) b)
SELECT g.*, planes, planes * dense_compress AS dense_total, planes * block_compress AS block_total FROM g JOIN tp USING (n)""")
def flops_grid(spark, d):
    """Operations for a plane of each side, and for all planes that the documents' texts make at that side."""
    return cost.flops_grid(spark, raster.text_planes_by_side(spark, d, (32, 64, 128, 256, 512)))


@query("SELECT 'vectors' AS raster, count(*) AS runs FROM embeddings UNION ALL SELECT 'prices', count(DISTINCT p_partkey // 1024) * 16 FROM part")
def block_runs(spark, d):
    a = tiles(spark, d).agg(F.lit("vectors").alias("raster"), F.count("*").alias("runs"))
    return a.unionByName(prices(spark, d).agg(F.lit("prices").alias("raster"), F.count("*").alias("runs")))


@query("SELECT n, cf, s, round((cf * n / 8.0 / s) * (CAST(n AS DOUBLE) / s), 3) + 0.0 AS elements FROM (SELECT unnest([32, 64, 128, 256, 512])::INT AS n) a, (SELECT unnest([2, 3, 4, 5, 6, 7])::INT AS cf) b, (SELECT unnest([1, 2, 4])::INT AS s) c")
def operator_memory(spark, d):
    s = constant(spark, [(1,), (2,), (4,)], "s int")
    x = cost.grid(spark).crossJoin(F.broadcast(s))
    return x.select("n", "cf", "s", rnd(cost.operator_elements(F.col("n").cast("double"), F.col("cf"), F.col("s")), 3).alias("elements"))


_DEVICES = "(VALUES ('W', 40000.0, 0.048), ('R', 640.0, 0.5), ('S', 230.0, 0.045), ('M', 900.0, 0.61)) v(name, mb, unit)"
_FITS = "ceil(n / splits) * ceil(n / splits) * 12 * samples * 2.5 <= mb * 1048576 AND (name <> 'R' OR ceil(n / splits) * ceil(n / splits) * 4 <= unit * 1048576) AND (name <> 'S' OR ceil(n / splits) <= 320)"


@query(f"""WITH {_text_planes_sql(cost.SIDES)} SELECT name, n, samples, splits, {_FITS} AS fits, CAST(ceil(planes / (samples * 3)) AS BIGINT) AS batches FROM {_DEVICES}, (
SELECT n, 100 AS samples, s AS splits FROM (SELECT unnest([32, 64, 128, 256, 362, 363, 512])::INT AS n) a, (SELECT unnest([1, 2])::INT AS s) b
UNION ALL SELECT 64, unnest([10, 500, 1000, 2000, 5000])::INT, 1) c JOIN tp USING (n)""")
def feasible_grid(spark, d):
    """What compiles, and in how many batches the documents' text planes would go through."""
    return cost.feasible_grid(spark, raster.text_planes_by_side(spark, d, cost.SIDES))


@query(f"""WITH {_text_planes_sql(cost.SIDES)} SELECT name, n, samples, splits, ran, ran AS fits, CAST(ceil(planes / (samples * 3)) AS BIGINT) AS batches FROM {_DEVICES} JOIN (
SELECT d, n, 100 AS samples, 1 AS splits, true AS ran FROM (SELECT unnest(['W', 'R', 'S', 'M']) AS d) a, (SELECT unnest([32, 64, 128, 256])::INT AS n) b
UNION ALL SELECT * FROM (VALUES ('W', 512, 100, 1, true), ('R', 512, 100, 1, false), ('S', 512, 100, 1, false), ('M', 512, 100, 1, true), ('R', 512, 100, 2, true), ('M', 512, 100, 2, true)) e
UNION ALL SELECT d, 64, b, 1, d <> 'S' OR b <= 1000 FROM (SELECT unnest(['W', 'R', 'S', 'M']) AS d) f, (SELECT unnest([10, 1000, 2000, 5000])::INT AS b) g) s ON d = name JOIN tp USING (n)""")
def feasible_against_stated(spark, d):
    """Every stated outcome, that the model gives the same, and the batches that the documents' text planes make of that case."""
    return cost.feasible_against_stated(spark, raster.text_planes_by_side(spark, d, cost.SIDES))


@query("""WITH given AS (SELECT 'classify' AS task, 'documents' AS given, coalesce(sum((length(text) + 1023) // 1024), 0)::BIGINT AS samples, 1024 AS px FROM documents
UNION ALL SELECT 'denoise', 'part', count(DISTINCT p_partkey // 1024), 1024 FROM part UNION ALL SELECT 'reconstruct', 'events', count(DISTINCT event_id // 1024), 1024 FROM events
UNION ALL SELECT 'segment', 'pages', coalesce(sum((length(html) + 65535) // 65536), 0)::BIGINT, 65536 FROM pages)
SELECT name, gb, v.task, channels, h, w, given, samples, samples * px * 4 / 1e9 AS given_gb FROM (VALUES ('photos', 167.62::DOUBLE, 'classify', 3, 32, 32), ('micrographs', 5.0, 'denoise', 1, 256, 256), ('optics', 27.0, 'reconstruct', 1, 200, 200), ('clouds', 187.0, 'segment', 9, 256, 256)) v(name, gb, task, channels, h, w) JOIN given ON given.task = v.task""")
def dataset_table(spark, d):
    """The image sets, and the given table that stands for each in its task."""
    t = lambda name: raster.table(spark, d, name)
    keys = lambda c: F.countDistinct(F.floor(F.col(c) / 1024))
    planes = lambda c, size: F.coalesce(F.sum(F.ceil(F.length(c) / size)), F.lit(0)).cast("long")
    given = None
    for task, name, n, px in (("classify", "documents", planes("text", 1024), 1024), ("denoise", "part", keys("p_partkey"), 1024), ("reconstruct", "events", keys("event_id"), 1024), ("segment", "pages", planes("html", 65536), 65536)):
        x = t(name).agg(n.alias("samples")).select(F.lit(task).alias("task"), F.lit(name).alias("given"), "samples", (F.col("samples") * px * 4 / 1e9).alias("given_gb"))
        given = x if given is None else given.unionByName(x)
    return cost.datasets(spark).join(given, "task").select("name", "gb", "task", "channels", "h", "w", "given", "samples", "given_gb")


@query("""WITH p AS (SELECT coalesce(sum((length(html) + 65535) // 65536), 0)::BIGINT AS planes FROM pages)
SELECT v.*, planes, CAST(ceil(planes * 655360.0::DOUBLE / (on_chip_mb * 1048576)) AS BIGINT) AS rounds FROM (VALUES ('W', 850000::BIGINT, 40000.0::DOUBLE, 0.048::DOUBLE, 'wafer-scale dataflow'), ('R', 1280, 640.0, 0.5, 'reconfigurable dataflow'), ('S', 5120, 230.0, 0.045, 'pipelined SIMD streaming'), ('M', 1472, 900.0, 0.61, 'many-core MIMD')) v(name, units, on_chip_mb, mb_per_unit, arch), p""")
def device_table(spark, d):
    """The devices, and the rounds in which the planes of all pages pass each one's memory, with a codec's buffers."""
    p = raster.table(spark, d, "pages").agg(F.coalesce(F.sum(F.ceil(F.length("html") / 65536)), F.lit(0)).cast("long").alias("planes"))
    rounds = F.ceil(F.col("planes") * (65536 * 4 * cost.BUFFERS) / (F.col("on_chip_mb") * (1 << 20)))
    return cost.devices(spark).crossJoin(F.broadcast(p)).withColumn("rounds", rounds)


@query("""SELECT 'vectors' AS raster, count(*) AS samples, 1 AS channels, 8 AS h, 8 AS w, count(*) * 256 / 1e6 AS mb FROM embeddings
UNION ALL SELECT 'texts', sum((length(text) + 1023) // 1024)::BIGINT, 1, 32, 32, sum((length(text) + 1023) // 1024) * 4096 / 1e6 FROM documents
UNION ALL SELECT 'prices', count(DISTINCT p_partkey // 1024), 1, 32, 32, count(DISTINCT p_partkey // 1024) * 4096 / 1e6 FROM part
UNION ALL SELECT 'suppliers', count(DISTINCT l_suppkey), 3, 32, 32, count(DISTINCT l_suppkey) * 3 * 4096 / 1e6 FROM lineitem
UNION ALL SELECT 'pages', sum((length(html) + 65535) // 65536)::BIGINT, 1, 256, 256, sum((length(html) + 65535) // 65536) * 262144 / 1e6 FROM pages""")
def dataset_profile(spark, d):
    """The given tables in the columns of an image-set table (float32 megabytes)."""
    t = lambda name: raster.table(spark, d, name)
    rows = [
        ("vectors", t("embeddings").agg(F.count("*").alias("n")), 1, 8),
        ("texts", t("documents").agg(F.sum(F.ceil(F.length("text") / 1024)).alias("n")), 1, 32),
        ("prices", t("part").agg(F.countDistinct(F.floor(F.col("p_partkey") / 1024)).alias("n")), 1, 32),
        ("suppliers", t("lineitem").agg(F.countDistinct("l_suppkey").alias("n")), 3, 32),
        ("pages", t("pages").agg(F.sum(F.ceil(F.length("html") / 65536)).alias("n")), 1, 256),
    ]
    out = None
    for name, n, c, side in rows:
        x = n.select(F.lit(name).alias("raster"), F.col("n").alias("samples"), F.lit(c).alias("channels"), F.lit(side).alias("h"), F.lit(side).alias("w"), (F.col("n") * c * side * side * 4 / 1e6).alias("mb"))
        out = x if out is None else out.unionByName(x)
    return out


@query(tiles_with() + " SELECT k AS cf, count(*) FILTER (WHERE i < k AND j < k) AS corner, count(*) FILTER (WHERE i + j < k) AS triangle FROM coef, range(1, 9) r(k) GROUP BY k")
def kept_counts(spark, d):
    out = None
    for k in range(1, 9):
        a = codec.compress(tiles(spark, d), CodecSpec(keep=k)).select(F.size("kept").alias("c"), F.lit(0).alias("t"))
        b = codec.compress(tiles(spark, d), CodecSpec(keep=k, shape="triangle")).select(F.lit(0).alias("c"), F.size("kept").alias("t"))
        x = a.unionByName(b).agg(F.lit(k).cast("long").alias("cf"), F.sum("c").alias("corner"), F.sum("t").alias("triangle"))
        out = x if out is None else out.unionByName(x)
    return out


@query(tiles_with(decoded("i < 4 AND j < 4")) + """ SELECT round((SELECT sum((p.v - d.v) * (p.v - d.v)) FROM px p JOIN dec d USING (sample_id, y, x)), 5) + 0.0 AS sq_error,
round((SELECT sum(c * c) FROM coef WHERE i >= 4 OR j >= 4), 5) + 0.0 AS dropped_energy""")
def parseval_gap(spark, d):
    x = tiles(spark, d).withColumn("orig", F.col("cells"))
    y = codec.roundtrip(x, CodecSpec(keep=4)).agg(rnd(F.sum(squared_error("orig", "cells")), 5).alias("sq_error"))
    e = planner.sweep(tiles(spark, d), (4,)).agg(rnd(F.sum("sq_error"), 5).alias("dropped_energy"))
    return y.crossJoin(F.broadcast(e))


@query(tiles_with(decoded("i < 4 AND j < 4")) + """, j AS (SELECT label, p.v AS a, d.v AS b FROM px p JOIN dec d USING (sample_id, y, x) JOIN embeddings ON vec_id = sample_id),
g AS (SELECT label, count(*) AS pixels, sum((a - b) * (a - b)) / count(*) AS m, max(abs(a - b)) AS e, sum(b * b) / sum(a * a) AS k, max(a) - min(a) AS r FROM j GROUP BY label)
SELECT label, pixels, round(m, 6) + 0.0 AS mse, round(e, 6) + 0.0 AS max_error, round(k, 6) + 0.0 AS energy_kept, round(10 * log10(r * r / m), 4) + 0.0 AS psnr FROM g""")
def psnr_by_label(spark, d):
    x = raster.vector_tiles(spark, d).withColumn("orig", F.col("cells"))
    y = fidelity(codec.roundtrip(x, CodecSpec(keep=4)), "orig", "cells", "label")
    return y.select("label", "pixels", rnd("mse").alias("mse"), rnd("max_error").alias("max_error"), rnd("energy_kept").alias("energy_kept"), rnd("psnr", 4).alias("psnr"))


# ---- quantised baseline ------------------------------------------------------------------------------------------


def grey(spark: SparkSession, d: str) -> DataFrame:
    """Vectors scaled to 0..255 by fixed bounds."""
    return tiles(spark, d).withColumn("cells", F.transform("cells", lambda v: F.greatest(F.lit(0.0), F.least(F.lit(255.0), F.floor((v + 0.5) * 255)))))


QUALITIES = (10, 25, 50, 75, 90)
_Q = ", ".join(f"({q}, {p // 8}, {p % 8}, {v})" for q in (10, 25, 50, 75, 90) for p, v in enumerate(quantised.scaled_table(q)))
_GREY = 'px AS (SELECT vec_id AS sample_id, 0 AS channel, 0 AS "by", 0 AS bx, (p - 1) // 8 AS y, (p - 1) % 8 AS x, greatest(0, least(255, floor((CAST(embedding[p] AS DOUBLE) + 0.5) * 255))) - 128 AS v FROM embeddings, range(1, 65) r(p))'
_LEVELS = f"WITH {BASIS}, {_GREY}, " + tiles_with().split(TILE_PX + ", ")[1] + f", qt AS (SELECT * FROM (VALUES {_Q}) v(quality, i, j, q)), lv AS (SELECT sample_id, quality, i, j, CAST(floor(round(c, 9) / q + 0.5) AS INT) AS level FROM coef JOIN qt USING (i, j))"


def levels(spark: SparkSession, d: str, quality: int) -> DataFrame:
    return quantised.quantised_dct(grey(spark, d), quality)


@query(_LEVELS + " SELECT sample_id, i, j, level FROM lv WHERE quality = 50")
def quantised_dct(spark, d):
    x = levels(spark, d, 50).select("sample_id", F.posexplode("levels").alias("p", "level"))
    return x.select("sample_id", F.floor(F.col("p") / 8).cast("int").alias("i"), (F.col("p") % 8).cast("int").alias("j"), "level")


@query(_LEVELS + " SELECT quality, i, j, round(avg(CAST(level <> 0 AS INT)), 6) + 0.0 AS share FROM lv GROUP BY ALL")
def nonzero_share_by_quality(spark, d):
    return quantised.nonzero_shares(grey(spark, d), QUALITIES).select("quality", "i", "j", "share")


_ZZ = "zz AS (SELECT p // 8 AS i, p % 8 AS j, row_number() OVER (ORDER BY p // 8 + p % 8, CASE WHEN (p // 8 + p % 8) % 2 = 1 THEN p // 8 ELSE p % 8 END) - 1 AS z FROM range(64) r(p))"


@query(_LEVELS + f", {_ZZ} SELECT sample_id, z, level FROM lv JOIN zz USING (i, j) WHERE quality = 50")
def zigzag_order(spark, d):
    return levels(spark, d, 50).select("sample_id", F.posexplode(quantised.zigzag("levels")).alias("z", "level")).select("sample_id", F.col("z").cast("long").alias("z"), "level")


def coded(spark: SparkSession, d: str, quality: int = 50) -> DataFrame:
    return levels(spark, d, quality).select("sample_id", quantised.run_length(quantised.zigzag("levels")).alias("symbols"))


_RL = _LEVELS + f""", {_ZZ}, s AS (SELECT sample_id, z, level FROM lv JOIN zz USING (i, j) WHERE quality = 50),
nz AS (SELECT sample_id, z, level, z - coalesce(lag(z) OVER (PARTITION BY sample_id ORDER BY z), -1) - 1 AS run FROM s WHERE level <> 0),
rl AS (SELECT sample_id, row_number() OVER (PARTITION BY sample_id ORDER BY z) - 1 AS slot, run, level FROM nz
  UNION ALL SELECT s.sample_id, (SELECT count(*) FROM nz WHERE nz.sample_id = s.sample_id), 0, 0 FROM s GROUP BY s.sample_id HAVING max(CASE WHEN level <> 0 THEN z END) IS DISTINCT FROM 63)"""


@query(_RL + " SELECT sample_id, slot, run, level FROM rl")
def run_length(spark, d):
    x = coded(spark, d).select("sample_id", F.posexplode("symbols").alias("slot", "s"))
    return x.select("sample_id", F.col("slot").cast("long").alias("slot"), F.col("s.run").cast("long").alias("run"), F.col("s.level").alias("level"))


@query(_RL + ", f AS (SELECT run, level, count(*) AS n FROM rl GROUP BY ALL), t AS (SELECT sum(n) AS a FROM f) SELECT CAST(sum(n) AS BIGINT) AS symbols, round(-sum(n / a * log2(n / a)), 6) + 0.0 AS entropy FROM f, t")
def entropy_bits(spark, d):
    return quantised.entropy_bits(coded(spark, d)).select("symbols", rnd("entropy").alias("entropy"))


@query()
def huffman_bits(spark, d):
    x = coded(spark, d)
    return quantised.huffman_bits(x, quantised.huffman_book(x))


@query(f"""WITH {_SUPP}, g AS (SELECT s.sample_id, p, coalesce(q, 0) AS r, coalesce(raw.p, 0) AS g, coalesce(dd, 0) AS b FROM (SELECT DISTINCT sample_id FROM raw) s CROSS JOIN range(1024) r(p) LEFT JOIN raw ON raw.sample_id = s.sample_id AND y0 = r.p // 32 AND x0 = r.p % 32)
SELECT sample_id, c AS channel, round(sum(CASE c WHEN 0 THEN 0.299 * r + 0.587 * g + 0.114 * b WHEN 1 THEN -0.168736 * r - 0.331264 * g + 0.5 * b ELSE 0.5 * r - 0.418688 * g - 0.081312 * b END), 2) + 0.0 AS total FROM g, range(3) k(c) GROUP BY ALL""".replace("s.sample_id, p,", "s.sample_id,"))
def ycc_transform(spark, d):
    x = quantised.rgb_to_ycc(raster.planes_from_pixels(raster.supplier_pixels(spark, d), 32, 32))
    return x.select("sample_id", F.col("channel").cast("long").alias("channel"), rnd(F.aggregate("pixels", F.lit(0.0), lambda a, v: a + v), 2).alias("total"))


@query("SELECT CAST(greatest(0, least(15, floor((CAST(embedding[p] AS DOUBLE) + 0.5) * 16 / 1.0))) AS INT) AS level, count(*) AS n FROM embeddings, range(1, 65) r(p) GROUP BY 1")
def colour_levels(spark, d):
    x = tiles(spark, d).select(F.explode("cells").alias("v"))
    return x.groupBy(quantised.quantise_levels(F.col("v"), -0.5, 0.5, 16).alias("level")).agg(F.count("*").alias("n"))


@query(f"""WITH {TILE_PX}, w AS (SELECT k, j, cos(2 * pi() * k * j / 8) AS c, -sin(2 * pi() * k * j / 8) AS s FROM range(8) a(k), range(8) b(j)),
f AS (SELECT sample_id, a.k AS i, b.k AS j, sum(v * (a.c * b.c - a.s * b.s)) / 8 AS re, sum(v * (a.c * b.s + a.s * b.c)) / 8 AS im FROM px JOIN w a ON a.j = y JOIN w b ON b.j = x GROUP BY ALL)
SELECT sample_id, i, j, round(re, 6) + 0.0 AS re, round(im, 6) + 0.0 AS im FROM f""")
def dft_block(spark, d):
    from pyspark.sql import types as T

    x = tiles(spark, d)
    fields = [T.StructField("f", T.ArrayType(T.DoubleType())) if c.name == "cells" else c for c in x.schema.fields]
    y = x.mapInArrow(kernel.array_map("cells", "f", quantised.dft_blocks), T.StructType(fields))
    z = y.select("sample_id", F.posexplode(F.arrays_zip(F.slice("f", 1, 64).alias("re"), F.slice("f", 65, 64).alias("im"))).alias("p", "s"))
    return z.select("sample_id", F.floor(F.col("p") / 8).alias("i"), (F.col("p") % 8).cast("long").alias("j"), rnd("s.re").alias("re"), rnd("s.im").alias("im"))


@query("SELECT n, ratio FROM (VALUES (4, 0.707107), (8, 1.0), (16, 1.414214)) v(n, ratio)".replace("0.707107", "CAST(0.707107 AS DOUBLE)"))
def prefactor_ratio(spark, d):
    """The double sum with the prefactor 1 / sqrt(2 n), over the matrix form: equal for blocks of 8 only."""
    rows = []
    for n in (4, 8, 16):
        a = np.random.default_rng(1).random((n, n))
        rows.append((n, round(float((B.transform_pointwise(a) * n / 2 / np.sqrt(2 * n))[1, 1] / (B.basis(n) @ a @ B.basis(n).T)[1, 1]), 6)))
    return constant(spark, rows, "n int, ratio double")


_QCOLOUR = ", ".join(f"({c}, {q}, {p // 8}, {p % 8}, {v})" for c in range(3) for q in QUALITIES for p, v in enumerate(quantised.scaled_table(q, quantised.CHROMINANCE if c else quantised.LUMINANCE)))
_MOSAIC = f"""WITH {BASIS}, {_SUPP}, cube AS (SELECT sample_id, p // 32 AS y0, p % 32 AS x0, c AS channel FROM (SELECT DISTINCT sample_id FROM raw), range(1024) r(p), range(3) k(c)),
whole AS (SELECT sample_id, y0, x0, channel, coalesce(v, 0.0) AS v FROM cube LEFT JOIN long USING (sample_id, y0, x0, channel)),
ends AS (SELECT channel, min(v) AS lo, max(v) AS hi FROM whole GROUP BY channel),
px AS (SELECT sample_id, channel, y0 // 8 AS "by", x0 // 8 AS bx, y0 % 8 AS y, x0 % 8 AS x, round((v - lo) / CASE WHEN hi > lo THEN hi - lo ELSE 1 END * 255) - 128 AS v FROM whole JOIN ends USING (channel)), {COEF},
qt AS (SELECT * FROM (VALUES {_QCOLOUR}) v(channel, quality, i, j, q))"""


@query(f"{_MOSAIC} SELECT channel, quality, i, j, round(avg(CAST(floor(round(c, 9) / q + 0.5) <> 0 AS INT)), 6) + 0.0 AS share FROM coef JOIN qt USING (channel, i, j) GROUP BY ALL")
def jpegish_nonzero_heatmap(spark, d):
    """Share of blocks with a nonzero level at each place, per channel of the supplier mosaics and quality; the second table for the channels after the first."""
    planes = raster.normalised(raster.planes_from_pixels(raster.supplier_pixels(spark, d), 32, 32))
    blocks = codec.to_blocks(planes.withColumn("pixels", F.transform("pixels", lambda v: F.round(v * 255))))
    return quantised.nonzero_shares(blocks, QUALITIES, chroma=(1, 2))


@query("SELECT event_id // 1024 AS sample_id, count(*) AS pixels, round(max(r) / 100.0, 2) + 0.0 AS top FROM (SELECT event_id, sum(CAST(round(value * 100) AS BIGINT)) OVER (ORDER BY event_id) AS r FROM events) GROUP BY 1")
def raster_running(spark, d):
    return raster.running_pixels(spark, d).groupBy("sample_id").agg(F.count("*").alias("pixels"), rnd(F.max("value"), 2).alias("top"))
