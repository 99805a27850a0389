"""The operators around the codecs: scans, joins, aggregates, windows, sorts, set operations and scalar functions."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions.spec import CodecSpec
from ..operators import codec
from ..plans import planner
from ..sources import raster
from .codecs import constant, prices, tiles
from .registry import PRICE_PX, TILE_PX, decoded, prices_with, query, rnd, tiles_with


def coefs(spark, d, keep=8):
    return codec.coefficients(tiles(spark, d), CodecSpec(keep=keep))


def longs(x, *names):
    return x.withColumns({n: F.col(n).cast("long") for n in names})


# ---- scans -------------------------------------------------------------------------------------------------------


@query("SELECT l_suppkey, l_extendedprice FROM lineitem WHERE l_quantity >= 45 AND l_shipdate >= TIMESTAMP '2000-01-01'")
def scan_filter_project(spark, d):
    return raster.table(spark, d, "lineitem").filter((F.col("l_quantity") >= 45) & (F.col("l_shipdate") >= F.lit("2000-01-01").cast("timestamp"))).select("l_suppkey", "l_extendedprice")


@query("SELECT o_orderstatus AS status, count(*) AS n, round(sum(o_totalprice), 2) + 0.0 AS total FROM orders WHERE o_orderstatus = 'F' GROUP BY 1")
def scan_partition_pruned(spark, d):
    """A copy written by status is read for one status only."""
    at = _own(spark)
    raster.table(spark, d, "orders").select("o_orderstatus", "o_totalprice").write.partitionBy("o_orderstatus").parquet(at)
    x = spark.read.parquet(at).filter("o_orderstatus = 'F'")
    return x.groupBy(F.col("o_orderstatus").alias("status")).agg(F.count("*").alias("n"), rnd(F.sum("o_totalprice"), 2).alias("total"))


def _own(spark) -> str:
    from ..sources.scratch import own_folder

    return own_folder(spark)


@query("SELECT f AS format, count(*) AS n, round(sum(s_acctbal), 2) + 0.0 AS total FROM supplier, (VALUES ('csv'), ('json'), ('orc')) v(f) GROUP BY f")
def csv_json_orc_copy(spark, d):
    x = raster.table(spark, d, "supplier").select("s_suppkey", "s_acctbal")
    out = None
    for f in ("csv", "json", "orc"):
        at = _own(spark)
        x.write.format(f).save(at)
        y = spark.read.schema(x.schema).format(f).load(at).agg(F.lit(f).alias("format"), F.count("*").alias("n"), rnd(F.sum("s_acctbal"), 2).alias("total"))
        out = y if out is None else out.unionByName(y)
    return out


@query()
def lossless_bytes(spark, d):
    """Sizes of lossless copies of the tiles, and of packed ones."""
    from ..sources.store import stored_bytes

    out = None
    for name, x in (("raw", tiles(spark, d)), ("cf4", codec.compress(tiles(spark, d), CodecSpec(keep=4))), ("cf2", codec.compress(tiles(spark, d), CodecSpec(keep=2)))):
        for zipped in ("none", "snappy", "gzip", "zstd"):
            at = _own(spark)
            x.write.option("compression", zipped).parquet(at)
            y = stored_bytes(spark.read.parquet(at)).select(F.lit(name).alias("data"), F.lit(zipped).alias("compression"), "bytes")
            out = y if out is None else out.unionByName(y)
    return out


@query(tiles_with() + " SELECT sample_id, round(sum(c * c), 6) + 0.0 AS energy FROM coef WHERE i < 3 AND j < 3 GROUP BY 1")
def source_shells_read(spark, d):
    """Coefficients stored by shell; reading three shells of eight."""
    from ..sources.store import read_kept, write_shells

    at = _own(spark)
    write_shells(tiles(spark, d), at)
    return read_kept(spark, at, 3).select("sample_id", rnd(planner.energy(F.col("kept"))).alias("energy"))


def _container(spark, d):
    from ..sources.store import BlockSpectrumSource, write_shells

    at = _own(spark)
    write_shells(tiles(spark, d), at)
    spark.dataSource.register(BlockSpectrumSource)
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")  # a setting of the running session
    return spark.read.format("blockspectrum").option("path", at).option("keep", 4).load()


@query(tiles_with() + " SELECT sample_id, round(sum(c * c), 6) + 0.0 AS energy FROM coef WHERE i < 4 AND j < 4 GROUP BY 1")
def source_container_read(spark, d):
    return _container(spark, d).select("sample_id", rnd(planner.energy(F.col("kept"))).alias("energy"))


@query(tiles_with() + " SELECT sample_id, round(sum(c * c), 6) + 0.0 AS energy FROM coef WHERE i < 4 AND j < 4 AND sample_id BETWEEN 100 AND 200 GROUP BY 1")
def source_container_pruned(spark, d):
    return _container(spark, d).filter("sample_id >= 100 AND sample_id <= 200").select("sample_id", rnd(planner.energy(F.col("kept"))).alias("energy"))


# ---- joins ---------------------------------------------------------------------------------------------------------


@query(tiles_with() + " SELECT i, j, count(*) AS n, round(sum(c * w), 6) + 0.0 AS weighted FROM coef JOIN (SELECT a AS i, b AS j, 1.0 / (1 + a + b) AS w FROM range(8) p(a), range(8) q(b)) USING (i, j) GROUP BY i, j")
def join_broadcast(spark, d):
    w = constant(spark, [(i, j, 1.0 / (1 + i + j)) for i in range(8) for j in range(8)], "i int, j int, w double")
    x = coefs(spark, d).join(F.broadcast(w), ["i", "j"]).groupBy("i", "j").agg(F.count("*").alias("n"), rnd(F.sum(F.col("coef") * F.col("w"))).alias("weighted"))
    return longs(x, "i", "j")


_PAIRED = tiles_with(decoded("i < 4 AND j < 4")) + " SELECT sample_id, round(sum((p.v - d.v) * (p.v - d.v)), 6) + 0.0 AS sq_error FROM px p JOIN dec d USING (sample_id, y, x) GROUP BY 1"


def _paired(spark, d, hint):
    a, b = tiles(spark, d), codec.roundtrip(tiles(spark, d), CodecSpec(keep=4)).withColumnRenamed("cells", "dec")
    from ..operators.measures import squared_error

    return a.join(b.hint(hint), ["sample_id", "channel", "by", "bx"]).select("sample_id", rnd(squared_error("cells", "dec")).alias("sq_error"))


@query(_PAIRED)
def join_shuffle_hash(spark, d):
    return _paired(spark, d, "shuffle_hash")


@query(_PAIRED)
def join_sort_merge(spark, d):
    return _paired(spark, d, "merge")


@query(tiles_with() + ", e AS (SELECT i, j, count(*) AS n, sum(c * c) AS e FROM coef GROUP BY ALL) SELECT cf, i, j, n, round(e, 4) + 0.0 AS energy FROM range(1, 9) r(cf) JOIN e ON i + j < cf")
def join_theta_mask(spark, d):
    """Coefficients of the tiles, summed by place, under every triangle."""
    cells = longs(coefs(spark, d).groupBy("i", "j").agg(F.count("*").alias("n"), F.sum(F.col("coef") ** 2).alias("e")), "i", "j")
    x = cells.join(F.broadcast(spark.range(1, 9).withColumnRenamed("id", "cf")), F.col("i") + F.col("j") < F.col("cf"))
    return x.select("cf", "i", "j", "n", rnd("e", 4).alias("energy"))


@query(tiles_with() + " SELECT band, count(*) AS n FROM (SELECT round(abs(c), 9) AS a FROM coef) JOIN (VALUES (0, 0.0, 0.01), (1, 0.01, 0.05), (2, 0.05, 0.2), (3, 0.2, 100.0)) v(band, lo, hi) ON a >= lo AND a < hi GROUP BY band")
def join_range_band(spark, d):
    bands = constant(spark, [(0, 0.0, 0.01), (1, 0.01, 0.05), (2, 0.05, 0.2), (3, 0.2, 100.0)], "band int, lo double, hi double")
    a = coefs(spark, d).select(F.round(F.abs("coef"), 9).alias("a"))
    return a.join(F.broadcast(bands), (F.col("a") >= F.col("lo")) & (F.col("a") < F.col("hi"))).groupBy("band").agg(F.count("*").alias("n"))


@query("""WITH t AS (SELECT time_bucket(INTERVAL 6 HOUR, ts, TIMESTAMP '2024-01-01') AS a, user_id, sum(CAST(round(value * 100) AS BIGINT)) AS c FROM events GROUP BY ALL)
SELECT e.event_type, count(*) AS n, sum(t.c)::BIGINT AS cents FROM events e JOIN t ON e.user_id = t.user_id AND e.ts >= t.a AND e.ts < t.a + INTERVAL 6 HOUR GROUP BY 1""")
def join_interval_tile(spark, d):
    """Events in the time span of their user's tile; spans are bucketed, so the range join is an equi-join."""
    e = raster.table(spark, d, "events").withColumn("a", F.window("ts", "6 hours")["start"])
    t = e.groupBy("user_id", "a").agg(F.sum(F.round(F.col("value") * 100).cast("long")).alias("c"))
    return e.join(t, ["user_id", "a"]).groupBy("event_type").agg(F.count("*").alias("n"), F.sum("c").alias("cents"))


@query("""WITH p AS (SELECT user_id, ts AS pts, event_id AS pid FROM events WHERE event_type = 'purchase')
SELECT e.event_id, p.pid FROM (SELECT * FROM events WHERE event_type = 'view') e ASOF LEFT JOIN p ON e.user_id = p.user_id AND e.ts >= p.pts""")
def join_asof_tile(spark, d):
    """For each view the user's latest purchase at or before it: one sort per user, no range join."""
    e = raster.table(spark, d, "events").filter("event_type IN ('view', 'purchase')")
    buy = F.when(F.col("event_type") == "purchase", F.col("event_id"))
    w = Window.partitionBy("user_id").orderBy("ts", F.col("event_type")).rowsBetween(Window.unboundedPreceding, 0)
    return e.withColumn("pid", F.last(buy, ignorenulls=True).over(w)).filter("event_type = 'view'").select("event_id", "pid")


@query("SELECT lang, count(*) AS n FROM documents WHERE doc_id IN (SELECT doc_id FROM labels) GROUP BY lang")
def join_semi_labels(spark, d):
    return raster.table(spark, d, "documents").select("doc_id", "lang").join(raster.table(spark, d, "labels"), "doc_id", "left_semi").groupBy("lang").agg(F.count("*").alias("n"))


@query("SELECT lang, count(*) AS n FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels) GROUP BY lang")
def join_anti_labels(spark, d):
    return raster.table(spark, d, "documents").select("doc_id", "lang").join(raster.table(spark, d, "labels"), "doc_id", "left_anti").groupBy("lang").agg(F.count("*").alias("n"))


@query(tiles_with() + ", a AS (SELECT sample_id, i, j FROM coef WHERE i < 4 AND j < 4), b AS (SELECT sample_id, i, j FROM coef WHERE i + j < 6) SELECT CASE WHEN a.i IS NULL THEN 'triangle' WHEN b.i IS NULL THEN 'corner' ELSE 'both' END AS side, count(*) AS n FROM a FULL JOIN b ON a.sample_id = b.sample_id AND a.i = b.i AND a.j = b.j GROUP BY 1")
def join_full_codec_diff(spark, d):
    a = coefs(spark, d, 4).select("sample_id", "i", "j", F.lit(1).alias("a"))
    b = codec.coefficients(tiles(spark, d), CodecSpec(keep=6, shape="triangle")).select("sample_id", "i", "j", F.lit(1).alias("b"))
    x = a.join(b, ["sample_id", "i", "j"], "full")
    return x.groupBy(F.when(F.col("a").isNull(), "triangle").when(F.col("b").isNull(), "corner").otherwise("both").alias("side")).agg(F.count("*").alias("n"))


@query("SELECT vec_id AS sample_id, p - 1 AS p, CAST(embedding[p] AS DOUBLE) AS v FROM embeddings, range(1, 65) r(p)")
def join_lateral_cells(spark, d):
    tiles(spark, d).createOrReplaceTempView("blockspectrum_tiles")
    return spark.sql("SELECT sample_id, CAST(c.pos AS BIGINT) AS p, c.col AS v FROM blockspectrum_tiles, LATERAL (SELECT * FROM posexplode(cells)) c")


@query("""WITH t AS (SELECT source, coalesce(sum((length(text) + 4095) // 4096), 0)::BIGINT AS planes FROM documents GROUP BY source)
SELECT shape, cf, s, source, planes, CAST(planes * 64 * (CASE shape WHEN 'corner' THEN cf * cf ELSE cf * (cf + 1) // 2 END) AS BIGINT) AS kept FROM (VALUES ('corner'), ('triangle')) a(shape), range(2, 8) b(cf), (VALUES (1), (2), (4)) c(s), t""")
def join_cross_specs(spark, d):
    """Every spec with every source of documents: the source's planes of 64 x 64, and the coefficients kept of them."""
    a, c = constant(spark, [("corner",), ("triangle",)], "shape string"), constant(spark, [(1,), (2,), (4,)], "s int")
    specs = a.crossJoin(F.broadcast(spark.range(2, 8).withColumnRenamed("id", "cf"))).crossJoin(F.broadcast(c))
    t = raster.table(spark, d, "documents").groupBy("source").agg(F.coalesce(F.sum(F.ceil(F.length("text") / 4096)), F.lit(0)).cast("long").alias("planes"))
    cf = F.col("cf")
    arity = F.when(F.col("shape") == "corner", cf * cf).otherwise(F.floor(cf * (cf + 1) / 2))
    return t.crossJoin(F.broadcast(specs)).select("shape", "cf", "s", "source", "planes", (F.col("planes") * 64 * arity).cast("long").alias("kept"))


# ---- aggregates ---------------------------------------------------------------------------------------------------


@query(tiles_with() + " SELECT greatest(i, j) AS shell, round(sum(c * c), 6) + 0.0 AS energy, count(*) AS n FROM coef GROUP BY 1")
def agg_shell_energy(spark, d):
    return longs(coefs(spark, d).groupBy(F.greatest("i", "j").alias("shell")).agg(rnd(F.sum(F.col("coef") ** 2)).alias("energy"), F.count("*").alias("n")), "shell")


@query(tiles_with() + " SELECT i + j AS diagonal, round(sum(c * c), 6) + 0.0 AS energy, round(stddev_samp(c), 6) + 0.0 AS spread FROM coef GROUP BY 1")
def agg_diagonal_energy(spark, d):
    return longs(coefs(spark, d).groupBy((F.col("i") + F.col("j")).alias("diagonal")).agg(rnd(F.sum(F.col("coef") ** 2)).alias("energy"), rnd(F.stddev_samp("coef")).alias("spread")), "diagonal")


@query(f"WITH {TILE_PX} SELECT count(DISTINCT floor(v * 1000)) AS levels, count(DISTINCT sample_id) AS tiles FROM px")
def agg_distinct_levels(spark, d):
    x = tiles(spark, d).select("sample_id", F.explode("cells").alias("v"))
    return x.agg(F.countDistinct(F.floor(F.col("v") * 1000)).alias("levels"), F.countDistinct("sample_id").alias("tiles"))


_GROUPED = " SELECT i % 2 AS a, j % 2 AS b, round(sum(c * c), 6) + 0.0 AS energy FROM coef GROUP BY "


def _grouped(x):
    return longs(x, "a", "b")


def _ab(spark, d):
    return coefs(spark, d).select((F.col("i") % 2).alias("a"), (F.col("j") % 2).alias("b"), (F.col("coef") ** 2).alias("e"))


@query(tiles_with() + _GROUPED + "GROUPING SETS ((i % 2, j % 2), (i % 2), ())")
def agg_grouping_sets(spark, d):
    x = _ab(spark, d)
    return _grouped(x.groupingSets([["a", "b"], ["a"], []], "a", "b").agg(rnd(F.sum("e")).alias("energy")))


@query(tiles_with() + _GROUPED + "CUBE (i % 2, j % 2)")
def agg_cube(spark, d):
    return _grouped(_ab(spark, d).cube("a", "b").agg(rnd(F.sum("e")).alias("energy")))


@query(tiles_with() + _GROUPED + "ROLLUP (i % 2, j % 2)")
def agg_rollup(spark, d):
    return _grouped(_ab(spark, d).rollup("a", "b").agg(rnd(F.sum("e")).alias("energy")))


@query(tiles_with() + " SELECT sample_id, " + ", ".join(f"round(sum(CASE WHEN i < {k} AND j < {k} THEN 0 ELSE c * c END), 6) + 0.0 AS cf{k}" for k in (2, 4, 6)) + " FROM coef GROUP BY 1")
def agg_pivot_cf(spark, d):
    x = planner.sweep(tiles(spark, d), (2, 4, 6)).groupBy("sample_id").pivot("cf", [2, 4, 6]).agg(F.sum("sq_error"))
    return x.select("sample_id", *[rnd(F.col(str(k))).alias(f"cf{k}") for k in (2, 4, 6)])


@query(tiles_with() + ", e AS (SELECT sample_id, k, sum(CASE WHEN i < k AND j < k THEN 0 ELSE c * c END) / 64 AS mse FROM coef, range(1, 9) r(k) GROUP BY ALL) SELECT sample_id, min(k) AS cf FROM e WHERE mse <= 0.01 GROUP BY 1")
def agg_best_cf(spark, d):
    return longs(planner.least_keep(tiles(spark, d), 0.01).select("sample_id", "cf"), "cf")


@query(tiles_with() + " SELECT CAST(floor(round(c, 9) * 10) AS BIGINT) AS bin, count(*) AS n FROM coef GROUP BY 1")
def agg_histogram(spark, d):
    return coefs(spark, d).groupBy(F.floor(F.round("coef", 9) * 10).alias("bin")).agg(F.count("*").alias("n"))


@query(f'WITH {PRICE_PX} SELECT sample_id, round(sum(v), 2) + 0.0 AS total FROM px GROUP BY 1')
def agg_compressed_sum(spark, d):
    """Sums of pixels from first coefficients alone."""
    return codec.compress(prices(spark, d), CodecSpec(keep=1)).groupBy("sample_id").agg(rnd(F.sum(planner.block_sum(F.col("kept"))), 2).alias("total"))


@query(f"WITH {TILE_PX} SELECT a.sample_id, round(sum(a.v * b.v), 6) + 0.0 AS dot FROM px a JOIN px b ON b.sample_id = a.sample_id + 1 AND a.x = b.x AND a.y = b.y GROUP BY 1")
def agg_compressed_dot(spark, d):
    """Inner products of neighbours from coefficients."""
    k = codec.compress(tiles(spark, d), CodecSpec(keep=8)).select("sample_id", "kept")
    other = k.select((F.col("sample_id") - 1).alias("sample_id"), F.col("kept").alias("next"))
    return k.join(other, "sample_id").select("sample_id", rnd(planner.inner_product(F.col("kept"), F.col("next"))).alias("dot"))


@query()
def agg_approx_distinct(spark, d):
    x = tiles(spark, d).select(F.explode("cells").alias("v")).select(F.floor(F.col("v") * 1000).alias("l"))
    return x.agg(F.approx_count_distinct("l", 0.02).alias("about"), F.countDistinct("l").alias("exact"), F.hll_sketch_estimate(F.hll_sketch_agg("l")).alias("sketch"))


@query()
def agg_approx_percentile(spark, d):
    x = tiles(spark, d).select(F.explode("cells").alias("v"))
    return x.agg(F.percentile_approx("v", [0.1, 0.5, 0.9], 10000).alias("about"), F.percentile("v", F.array(F.lit(0.1), F.lit(0.5), F.lit(0.9))).alias("exact"))


@query(tiles_with(decoded("i < 4 AND j < 4")) + " SELECT round(corr(p.v, d.v), 6) + 0.0 AS r, round(regr_slope(p.v, d.v), 6) + 0.0 AS slope, round(regr_r2(p.v, d.v), 6) + 0.0 AS r2 FROM px p JOIN dec d USING (sample_id, y, x)")
def agg_regression(spark, d):
    x = tiles(spark, d).withColumn("orig", F.col("cells"))
    y = codec.roundtrip(x, CodecSpec(keep=4)).select(F.inline(F.arrays_zip(F.col("orig").alias("a"), F.col("cells").alias("b"))))
    return y.agg(rnd(F.corr("a", "b")).alias("r"), rnd(F.regr_slope("a", "b")).alias("slope"), rnd(F.regr_r2("a", "b")).alias("r2"))


# ---- windows ------------------------------------------------------------------------------------------------------

_BLOCK_E = prices_with(', e AS (SELECT sample_id, "by", bx, round(sum(c * c), 2) AS e FROM coef GROUP BY ALL)'[2:])


def _energies(spark, d):
    k = codec.compress(prices(spark, d), CodecSpec(keep=8))
    return k.select("sample_id", F.col("by").cast("long").alias("by"), F.col("bx").cast("long").alias("bx"), F.round(planner.energy(F.col("kept")), 2).alias("e"))


@query(_BLOCK_E + ' SELECT sample_id, "by", bx, rank() OVER w AS rank, dense_rank() OVER w AS dense FROM e WINDOW w AS (PARTITION BY sample_id ORDER BY e DESC)')
def win_rank_energy(spark, d):
    w = Window.partitionBy("sample_id").orderBy(F.desc("e"))
    return longs(_energies(spark, d).select("sample_id", "by", "bx", F.rank().over(w).alias("rank"), F.dense_rank().over(w).alias("dense")), "rank", "dense")


@query(_BLOCK_E + ' SELECT sample_id, "by", bx, ntile(4) OVER (PARTITION BY sample_id ORDER BY e, "by", bx) AS quarter FROM e')
def win_ntile(spark, d):
    return longs(_energies(spark, d).select("sample_id", "by", "bx", F.ntile(4).over(Window.partitionBy("sample_id").orderBy("e", "by", "bx")).alias("quarter")), "quarter")


@query(_BLOCK_E + ' SELECT sample_id, "by", bx, round(percent_rank() OVER w, 6) + 0.0 AS pr, round(cume_dist() OVER w, 6) + 0.0 AS cd FROM e WINDOW w AS (PARTITION BY sample_id ORDER BY e)')
def win_percent_rank(spark, d):
    w = Window.partitionBy("sample_id").orderBy("e")
    return _energies(spark, d).select("sample_id", "by", "bx", rnd(F.percent_rank().over(w)).alias("pr"), rnd(F.cume_dist().over(w)).alias("cd"))


@query(_BLOCK_E + ' SELECT DISTINCT sample_id, first_value(e) OVER w AS first, last_value(e) OVER w AS last, nth_value(e, 2) OVER w AS second FROM e WINDOW w AS (PARTITION BY sample_id ORDER BY "by", bx ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)')
def win_first_last_nth(spark, d):
    w = Window.partitionBy("sample_id").orderBy("by", "bx").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return _energies(spark, d).select("sample_id", F.first("e").over(w).alias("first"), F.last("e").over(w).alias("last"), F.nth_value("e", 2).over(w).alias("second")).distinct()


@query("SELECT event_id // 1024 AS sample_id, event_id % 1024 // 32 AS y, event_id % 32 AS x, round(sum(CAST(round(value * 100) AS BIGINT)) OVER (ORDER BY event_id) / 100.0, 2) + 0.0 AS v FROM events")
def win_running_sum(spark, d):
    """A running total over all events by sums of slices: no window sees the whole table."""
    x = raster.running_pixels(spark, d)
    return x.select("sample_id", F.col("y").cast("long").alias("y"), F.col("x").cast("long").alias("x"), rnd("value", 2).alias("v"))


@query(tiles_with() + " SELECT sample_id, s AS shell, round(sum(e) OVER (PARTITION BY sample_id ORDER BY s), 6) + 0.0 AS upto FROM (SELECT sample_id, greatest(i, j) AS s, sum(c * c) AS e FROM coef GROUP BY ALL)")
def win_cumulative_energy(spark, d):
    x = coefs(spark, d).groupBy("sample_id", F.greatest("i", "j").cast("long").alias("shell")).agg(F.sum(F.col("coef") ** 2).alias("e"))
    w = Window.partitionBy("sample_id").orderBy("shell").rowsBetween(Window.unboundedPreceding, 0)
    return x.select("sample_id", "shell", rnd(F.sum("e").over(w)).alias("upto"))


@query("SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 DAY PRECEDING AND CURRENT ROW) AS n FROM events")
def win_range_interval(spark, d):
    x = raster.table(spark, d, "events").select("event_id", "user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("t"))
    w = Window.partitionBy("user_id").orderBy("t").rangeBetween(-86_400_000_000, 0)
    return x.select("event_id", F.count("*").over(w).alias("n"))


# ---- sorts, limits, sets ---------------------------------------------------------------------------------------


@query(tiles_with() + " SELECT sample_id, round(sum(CASE WHEN i < 4 AND j < 4 THEN 0 ELSE c * c END), 9) + 0.0 AS sq_error FROM coef GROUP BY 1 ORDER BY 2 DESC, 1 LIMIT 10")
def topk_worst_planes(spark, d):
    x = planner.sweep(tiles(spark, d), (4,)).select("sample_id", rnd("sq_error", 9).alias("sq_error"))
    return x.orderBy(F.desc("sq_error"), "sample_id").limit(10)


@query(tiles_with() + ", r AS (SELECT sample_id, i, j, row_number() OVER (PARTITION BY sample_id ORDER BY round(abs(c), 9) DESC, i, j) AS k FROM coef) SELECT sample_id, i, j, k FROM r WHERE k <= 16")
def topk_coefs_per_block(spark, d):
    """The largest coefficients of each block; their number is fixed, their places are not. Sorted inside a row, without a shuffle."""
    k = codec.compress(tiles(spark, d), CodecSpec(keep=8))
    best = F.slice(F.array_sort(F.transform("kept", lambda c, p: F.struct((-F.round(F.abs(c), 9)).alias("a"), p.alias("p")))), 1, 16)
    x = k.select("sample_id", F.posexplode(best).alias("k", "s"))
    return x.select("sample_id", F.floor(F.col("s.p") / 8).alias("i"), (F.col("s.p") % 8).cast("long").alias("j"), (F.col("k") + 1).cast("long").alias("k"))


@query("SELECT p_partkey, p_retailprice FROM part ORDER BY p_retailprice DESC, p_partkey LIMIT 20 OFFSET 10")
def limit_offset(spark, d):
    return raster.table(spark, d, "part").select("p_partkey", "p_retailprice").orderBy(F.desc("p_retailprice"), "p_partkey").offset(10).limit(20)


@query("SELECT count(*) AS n, true AS ordered FROM part")
def sort_within(spark, d):
    """Rows sorted inside each partition, without a shuffle: no row is less than the one before it."""
    x = raster.table(spark, d, "part").select("p_retailprice", "p_partkey").sortWithinPartitions("p_retailprice", "p_partkey")

    def run(batches):
        import pyarrow as pa

        last, n, ok = None, 0, True
        for batch in batches:
            rows = list(zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()))
            for r in rows:
                ok, last, n = ok and (last is None or last <= r), r, n + 1
        yield pa.RecordBatch.from_arrays([pa.array([n]), pa.array([ok])], ["n", "ordered"])

    return x.mapInArrow(run, "n long, ordered boolean").agg(F.sum("n").alias("n"), F.min("ordered").alias("ordered"))


def _mask(spark, shape, cf):
    return constant(spark, [(i, j) for i in range(8) for j in range(8) if (max(i, j) < cf if shape == "corner" else i + j < cf)], "i long, j long")


_MASK = "SELECT i, j FROM range(8) a(i), range(8) b(j) WHERE "


@query(f"{_MASK} i < 4 AND j < 4 UNION ALL {_MASK} i + j < 6")
def set_union(spark, d):
    return _mask(spark, "corner", 4).unionByName(_mask(spark, "triangle", 6))


@query(f"{_MASK} i < 4 AND j < 4 INTERSECT {_MASK} i + j < 6")
def set_intersect_masks(spark, d):
    return _mask(spark, "corner", 4).intersect(_mask(spark, "triangle", 6))


@query(f"{_MASK} i < 4 AND j < 4 EXCEPT {_MASK} i + j < 6")
def set_except_masks(spark, d):
    return _mask(spark, "corner", 4).subtract(_mask(spark, "triangle", 6))


@query("SELECT user_id FROM events WHERE event_type = 'view' EXCEPT ALL SELECT user_id FROM events WHERE event_type = 'click'")
def set_except_all(spark, d):
    e = raster.table(spark, d, "events")
    return e.filter("event_type = 'view'").select("user_id").exceptAll(e.filter("event_type = 'click'").select("user_id"))


@query("SELECT user_id FROM events WHERE event_type = 'view' INTERSECT ALL SELECT user_id FROM events WHERE event_type = 'click'")
def set_intersect_all(spark, d):
    e = raster.table(spark, d, "events")
    return e.filter("event_type = 'view'").select("user_id").intersectAll(e.filter("event_type = 'click'").select("user_id"))


@query("SELECT DISTINCT event_type, user_id % 7 AS g FROM events")
def set_distinct(spark, d):
    return raster.table(spark, d, "events").select("event_type", (F.col("user_id") % 7).alias("g")).distinct()


# ---- scalar functions ---------------------------------------------------------------------------------------------


@query("SELECT event_id, round(sqrt(abs(value)), 6) + 0.0 AS a, round(log2(abs(value) + 1), 6) + 0.0 AS b, CAST(floor(value) AS BIGINT) AS c, CAST(sign(value) AS DOUBLE) AS e, greatest(value, 10.0) AS f, event_id % 7 AS g FROM events")
def fn_math(spark, d):
    v = F.col("value")
    return raster.table(spark, d, "events").select("event_id", rnd(F.sqrt(F.abs(v))).alias("a"), rnd(F.log2(F.abs(v) + 1)).alias("b"), F.floor(v).alias("c"), F.signum(v).alias("e"), F.greatest(v, F.lit(10.0)).alias("f"), F.pmod("event_id", F.lit(7)).alias("g"))


@query("SELECT event_id, event_id << 3 AS a, event_id >> 2 AS b, event_id & 255 AS c, xor(event_id, 170) AS e, CAST(bit_count(event_id) AS INT) AS f FROM events")
def fn_bits(spark, d):
    e = F.col("event_id")
    return raster.table(spark, d, "events").select("event_id", F.shiftleft(e, 3).alias("a"), F.shiftright(e, 2).alias("b"), e.bitwiseAND(F.lit(255)).alias("c"), e.bitwiseXOR(F.lit(170)).alias("e"), F.bit_count(e).alias("f"))


@query("SELECT doc_id, length(text) AS n, upper(lang) AS l, concat_ws('-', lang, source) AS k, len(string_split(text, ' ')) AS w, md5(text) AS h, replace(source, 'src', 's') AS s FROM documents")
def fn_string(spark, d):
    t = F.col("text")
    x = raster.table(spark, d, "documents").select("doc_id", F.length(t).alias("n"), F.upper("lang").alias("l"), F.concat_ws("-", "lang", "source").alias("k"), F.size(F.split(t, " ")).alias("w"), F.md5(t).alias("h"), F.regexp_replace("source", "src", "s").alias("s"))
    return longs(x, "n", "w")


@query("SELECT o_orderkey, year(o_orderdate) AS y, dayofmonth(o_orderdate) AS dm, date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) AS n, CAST(date_trunc('month', o_orderdate) AS TIMESTAMP) AS m FROM orders")
def fn_date(spark, d):
    c = F.col("o_orderdate")
    x = raster.table(spark, d, "orders").select("o_orderkey", F.year(c).alias("y"), F.dayofmonth(c).alias("dm"), F.datediff(c.cast("date"), F.lit("1995-01-01").cast("date")).alias("n"), F.date_trunc("month", c.cast("timestamp")).alias("m"))
    return longs(x, "y", "dm", "n")


@query("SELECT vec_id, len(list_filter(embedding, lambda x: x > 0)) AS positive, round(list_max(embedding)::DOUBLE, 6) + 0.0 AS top, len(embedding[3:10]) AS part, CAST(embedding[1] AS DOUBLE) AS first FROM embeddings")
def fn_array(spark, d):
    e = F.col("embedding")
    x = raster.table(spark, d, "embeddings").select("vec_id", F.size(F.filter(e, lambda v: v > 0)).alias("positive"), rnd(F.array_max(e).cast("double")).alias("top"), F.size(F.slice(e, 3, 8)).alias("part"), F.element_at(e, 1).cast("double").alias("first"))
    return longs(x, "positive", "part")


@query("SELECT n_nationkey, CASE n_regionkey WHEN 0 THEN 'a' WHEN 1 THEN 'b' ELSE '-' END AS code FROM nation")
def fn_map(spark, d):
    book = F.map_from_arrays(F.array(F.lit(0), F.lit(1)), F.array(F.lit("a"), F.lit("b")))
    return raster.table(spark, d, "nation").select("n_nationkey", F.coalesce(F.try_element_at(book, F.col("n_regionkey").cast("int")), F.lit("-")).alias("code"))


@query("SELECT event_id, json_extract_string(props, '$.k') AS k FROM events")
def fn_json(spark, d):
    return raster.table(spark, d, "events").select("event_id", F.get_json_object("props", "$.k").alias("k"))


# ---- edge rules and rasters ---------------------------------------------------------------------------------------

_UH = """raw AS (SELECT user_id AS sample_id, list_position(['click', 'error', 'purchase', 'signup', 'view'], event_type) - 1 AS channel, date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS y, hour(ts) AS x, sum(CAST(round(value * 100) AS BIGINT)) / 100.0 AS v FROM events GROUP BY ALL)"""


def _edge(rule: str, total: str, rows: str) -> None:
    @query(f"WITH {_UH} SELECT channel, count(DISTINCT sample_id) * {rows} AS blocks, round(sum({total}), 2) + 0.0 AS total FROM raw GROUP BY channel", f"edge_{rule}")
    def run(spark, d):
        b = codec.to_blocks(raster.user_hour_maps(spark, d), CodecSpec(edge=rule))
        x = b.groupBy("channel").agg(F.count("*").alias("blocks"), rnd(F.sum(F.aggregate("cells", F.lit(0.0), lambda a, v: a + v)), 2).alias("total"))
        return longs(x, "channel")


_edge("pad_zero", "v", "12")
_edge("crop", "CASE WHEN y < 24 THEN v ELSE 0 END", "9")
_edge("pad_edge", "CASE WHEN y = 29 THEN 3 * v ELSE v END", "12")


@query(f"WITH {_UH} SELECT channel, y, count(*) AS cells, round(sum(v), 2) + 0.0 AS total FROM raw GROUP BY ALL")
def raster_user_hour(spark, d):
    x = raster.user_hour_pixels(spark, d).groupBy("channel", "y").agg(F.count("*").alias("cells"), rnd(F.sum("value"), 2).alias("total"))
    return longs(x, "channel", "y")


@query("WITH c AS (SELECT doc_id, lang, text, unnest(range((length(text) + 1023) // 1024)) AS part FROM documents WHERE length(text) > 0) SELECT doc_id * 2097152 + part AS sample_id, lang, sum(list_sum(list_transform(string_split(substr(text, CAST(part * 1024 + 1 AS BIGINT), 1024), ''), lambda x: unicode(x))))::DOUBLE AS total FROM c GROUP BY ALL")
def raster_text(spark, d):
    return raster.text_rasters(spark, d).select("sample_id", "lang", F.aggregate("pixels", F.lit(0.0), lambda a, v: a + v).alias("total"))


@query("WITH c AS (SELECT page_id, html, unnest(range((length(html) + 65535) // 65536)) AS part FROM pages WHERE length(html) > 0) SELECT page_id * 2097152 + part AS sample_id, sum(list_sum(list_transform(string_split(substr(html, CAST(part * 65536 + 1 AS BIGINT), 65536), ''), lambda x: unicode(x))))::DOUBLE AS total FROM c GROUP BY ALL")
def raster_page(spark, d):
    return raster.page_rasters(spark, d).select("sample_id", F.aggregate("pixels", F.lit(0.0), lambda a, v: a + v).alias("total"))


@query(f'WITH {PRICE_PX} SELECT sample_id, "by" * 8 + y AS y, bx * 8 + x AS x, v FROM px')
def raster_ramp(spark, d):
    x = raster.price_planes(spark, d).select("sample_id", F.posexplode("pixels").alias("p", "v"))
    return x.select("sample_id", F.floor(F.col("p") / 32).alias("y"), (F.col("p") % 32).cast("long").alias("x"), "v")


@query("SELECT o_orderkey // 12288 AS sample_id, o_orderkey // 4096 % 3 AS channel, round(sum(o_totalprice), 2) + 0.0 AS total FROM orders GROUP BY ALL")
def raster_sweep(spark, d):
    """All orders as planes of 64 x 64 in three channels; the last plane is filled with zeros."""
    planes = raster.planes_from_pixels(raster.key_pixels(raster.table(spark, d, "orders"), "o_orderkey", F.col("o_totalprice"), 64), 64, 64)
    total = rnd(F.aggregate("pixels", F.lit(0.0), lambda a, v: a + v), 2)
    return planes.select(F.floor(F.col("sample_id") / 3).cast("long").alias("sample_id"), (F.col("sample_id") % 3).cast("long").alias("channel"), total.alias("total"))


@query(f"WITH {PRICE_PX}, m AS (SELECT min(v) AS lo, max(v) AS hi FROM px) SELECT sample_id, round(sum((v - lo) / (hi - lo)), 6) + 0.0 AS total FROM px, m GROUP BY 1")
def raster_normalised(spark, d):
    return raster.normalised(raster.price_planes(spark, d)).select("sample_id", rnd(F.aggregate("pixels", F.lit(0.0), lambda a, v: a + v)).alias("total"))
