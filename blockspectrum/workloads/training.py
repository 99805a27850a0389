"""Learning on degraded data: every task under the base run, the corner, the triangle, the fixed-rate and the quantised coder.

One kernel degrades a block or a plane under all codecs at once, so all runs of a task learn in the same jobs. A row holds
the features of every run, or the clean block where degrading it in each pass costs less than what the runs would fill. Training sets are degraded; tests are reported raw and degraded, since that choice decides
some results. All tasks' measures are one table of rows (workload, codec, cf, test_policy, epoch, split, metric, value),
made once for a session and a folder of tables; the queries are views of it.
"""

from __future__ import annotations

from concurrent.futures import ThreadPoolExecutor

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..baselines import coders, quantised
from ..functions import kernel
from ..functions.spec import CodecSpec
from ..learn.models import NetBank, Ridge, sums
from ..operators import codec
from ..operators.measures import against_base, within
from ..sources import raster
from .codecs import prices, tiles
from .registry import query, rnd

SCHEMA = "workload string, codec string, cf int, test_policy string, epoch int, split string, metric string, value double"
KEEPS = (2, 3, 4, 5, 6, 7)
EPOCHS = 30
#: Quality factors of the quantised coder, in place of a kept corner.
QUALITIES = (10, 25, 50, 75, 90)
GRID = (("corner", KEEPS), ("triangle", KEEPS))
LANGS = ("de", "en", "es", "fr")
EDGES = np.array([31.5, 45.5, 64.5, 90.5, 96.5, 98.5, 100.5, 102.5, 104.5, 106.5, 109.5, 111.5, 113.5, 116.5, 122.5])


def written(df: DataFrame, zipped: str = "snappy") -> DataFrame:
    from .relational import _own

    at = _own(df.sparkSession)
    df.write.option("compression", zipped).parquet(at)
    return df.sparkSession.read.schema(df.schema).parquet(at)


def spread(df: DataFrame) -> DataFrame:
    """df over all cores. Only a table in fewer partitions than there are cores moves, so a large one never does."""
    cores = df.sparkSession.sparkContext.defaultParallelism
    return df.repartition(cores) if df.rdd.getNumPartitions() < cores else df


def together(f, items) -> list:
    """f of each item, in threads: an epoch's job is short, so learners that wait for each other's leave cores idle."""
    if len(items) < 2:
        return [f(x) for x in items]
    with ThreadPoolExecutor(len(items)) as pool:
        return list(pool.map(f, items))


def runs_of(kinds) -> list[tuple[str, int]]:
    return [("base", 8), *[(name, k) for name, keeps in kinds for k in keeps]]


def degrade(cells: np.ndarray, name: str, keep: int) -> np.ndarray:
    """Blocks of 8 x 8 after a codec; keep is the quality for the quantised coder, whose values lie in 0..255."""
    if name == "base":
        return cells
    if name == "fixed_rate":
        return coders.fixed_rate_blocks(cells, coders.matched_bits(keep))
    if name == "quantised":
        q = np.array(quantised.scaled_table(keep), float)
        full = CodecSpec(keep=8)
        return kernel.decode(np.floor(np.round(kernel.encode(cells - 128, full), 9) / q + 0.5) * q, full) + 128
    return kernel.project(cells, CodecSpec(keep=keep, shape=name))


def under_all(blocks: DataFrame, runs: list[tuple[str, int]]) -> DataFrame:
    """blocks (cells, y, test) to x (the cells under every run, one after another), y and test. Narrow."""

    def f(cells: np.ndarray) -> np.ndarray:
        return np.concatenate([degrade(cells, *r) for r in runs], axis=1)

    return blocks.select(F.col("cells").alias("x"), "y", "test").mapInArrow(kernel.array_map("x", "x", f), blocks.select(F.col("cells").alias("x"), "y", "test").schema)


def under(runs: list[tuple[str, int]]):
    """A function of blocks that gives them under every run: runs x blocks x cells. A codec that only drops coefficients is one product with what it makes of unit blocks."""
    made = [degrade(np.eye(64), *r) if r[0] in ("base", "corner", "triangle") else None for r in runs]

    def f(cells: np.ndarray) -> np.ndarray:
        cells = cells.astype(float)
        return np.stack([degrade(cells, *r) if m is None else cells @ m for r, m in zip(runs, made, strict=True)])

    return f


def rows_of(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    return spark.createDataFrame(rows, SCHEMA)


def learnt(label: str, runs: list[tuple[str, int]], df: DataFrame, bank: NetBank, prepare, measure, names: dict, epochs: int = EPOCHS, under=None) -> list[tuple]:
    """Trains and reports. names: metric to a function of the sums that measure gives."""
    out, size = [], len(measure(bank, bank.state[0, : bank.size], None, None))
    for e in range(epochs + 1):  # test rows of epoch e are measured in the pass of the next one
        loss, told = bank.epoch(df, prepare, measure, size, learn=e < epochs, under=under)
        for r, (name, keep) in enumerate(runs):
            if e < epochs:
                out.append((label, name, keep, "degraded", e, "train", "loss", float(loss[r])))
            if e:
                for policy, k in (("degraded", 0), ("raw", 1)):
                    out += [(label, name, keep, policy, e - 1, "test", m, float(f(told[r, k]))) for m, f in names.items()]
    return out


def _mean(k: int, n: int):
    return lambda s: s[k] / max(1.0, s[n])


def from_texts(rows: DataFrame, size: int, f, y: str, told=None) -> DataFrame:
    """rows (text, y, test) to x, y and test. f(planes of `size` code points, rows' y) gives x, y and for each row its plane. Narrow: planes of some texts go
    through f together (a megapixel at most), and no raster leaves Python. x is packed in single precision. told(code points of a whole text) gives a value for
    each character; f then has planes of them in place of y, and x are code points, kept as text."""
    most = max(1, (1 << 20) // size)

    def made(planes, at, batch, marks):
        own = batch.column(1).take(pa.array(np.concatenate(at))) if told is None else np.concatenate(marks)
        x, own, of = f(np.concatenate(planes), own)
        return pa.RecordBatch.from_arrays([kernel.packed_of(x) if told is None else kernel.texts_of(x), own, batch.column(2).take(pa.array(np.concatenate(at)[of]))], ["x", "y", "test"])

    def run(batches):
        for batch in batches:
            planes, at, marks, held = [], [], [], 0
            for k, text in enumerate(batch.column(0)):
                whole = raster.code_planes(text.as_py(), size)
                marked = None if told is None else told(whole.ravel()).reshape(whole.shape)
                for lo in range(0, len(whole), most):
                    part = whole[lo : lo + most]
                    if planes and held + len(part) > most:
                        yield made(planes, at, batch, marks)
                        planes, at, marks, held = [], [], [], 0
                    planes.append(part)
                    at.append(np.full(len(part), k))
                    if told is not None:
                        marks.append(marked[lo : lo + most])
                    held += len(part)
            if planes:
                yield made(planes, at, batch, marks)

    return rows.select(F.coalesce("text", F.lit("")).alias("text"), "y", "test").mapInArrow(run, f"x {'binary' if told is None else 'string'}, y {y}, test boolean")


def histograms(texts: DataFrame, runs: list[tuple[str, int]]) -> DataFrame:
    """documents to x (for each of their planes of 32 x 32 and every run the shares of 16 bins of its pixels, times 16), y (language) and test (every fifth document)."""

    def f(planes, y):
        cells, n = kernel.blocks_of(planes.reshape(-1, 32, 32), 8), len(planes)
        found = []
        for r in runs:
            x = degrade(cells, *r).reshape(n, -1)
            at = np.repeat(16 * np.arange(n, dtype=np.int32)[:, None], x.shape[1], axis=1)
            for edge in EDGES:
                at += x >= edge
            found.append(np.bincount(at.ravel(), minlength=16 * n).reshape(-1, 16) / 64.0)  # exact in single precision
        return np.concatenate(found, axis=1), y, np.arange(n)

    y = F.array_position(F.array(*[F.lit(x) for x in LANGS]), F.col("lang")).cast("int") - 1
    return from_texts(texts.filter(F.col("lang").isin(*LANGS)).select("text", y.alias("y"), (F.col("doc_id") % 5 == 0).alias("test")), 1024, f, "int")


def classify(spark: SparkSession, d: str, kinds=(*GRID, ("fixed_rate", KEEPS), ("quantised", QUALITIES)), hidden: int = 0, epochs: int = EPOCHS) -> list[tuple]:
    """Language of a text plane. Batches of 100 planes, rate 0.001."""
    runs = runs_of(kinds)
    df = written(histograms(spread(raster.table(spark, d, "documents").select("doc_id", "lang", "text")), runs), "zstd")
    bank = NetBank(len(runs), [16, *([hidden] if hidden else []), len(LANGS)], "softmax", 100, 0.001)

    def measure(bank, w, f, t):
        if f is None:
            return np.zeros(3)
        z = bank.predict(w, f)
        return np.array([bank.losses(z, t)[0].sum(), (z.argmax(axis=1) == t).sum(), len(t)])

    prepare = lambda x, y: (x.astype(float), y.astype(int)[None])
    return learnt("classify_mlp" if hidden else "classify", runs, df, bank, prepare, measure, {"loss": _mean(0, 2), "accuracy": _mean(1, 2)}, epochs)


def _squared(bank, w, f, t):
    if f is None:
        return np.zeros(2)
    return np.array([((bank.predict(w, f) - t) ** 2).sum(), t.size])


def denoise(spark: SparkSession, d: str, kinds=(*GRID, ("fixed_rate", KEEPS)), amplitudes=(5, 40, 100), epochs: int = EPOCHS) -> list[tuple]:
    """Price ramps with noise from key arithmetic; an encoder-decoder over blocks learns what to add to get the clean ones. Batches of 32 planes, rate 0.0005."""
    runs = runs_of(kinds)
    key = F.col("sample_id") * 1024 + F.col("by") * 256 + F.col("bx") * 8
    clean = prices(spark, d)

    def prepare(x, y):
        mean = x.mean(axis=-1, keepdims=True)
        return (x - mean) / 100, (y - mean) / 100

    def of(amp: int) -> list[tuple]:
        noisy = F.transform("cells", lambda v, p: v + (((key + F.floor(p / 8) * 32 + p % 8) * 7919 % 101) / 101.0 - 0.5) * amp)
        both = clean.select(noisy.alias("cells"), F.col("cells").alias("y"), ((F.col("by") + F.col("bx")) % 4 == 0).alias("test"))
        bank = NetBank(len(runs), [64, 16, 64], "mse", 32 * 16, 0.0005, residual=True)
        return learnt(f"denoise_{amp}", runs, written(under_all(both, runs), "zstd"), bank, prepare, _squared, {"loss": _mean(0, 1)}, epochs)

    return [row for rows in together(of, amplitudes) for row in rows]


def reconstruct(spark: SparkSession, d: str, kinds=GRID, epochs: int = EPOCHS) -> list[tuple]:
    """Running-total surfaces; an autoencoder of undamaged blocks, scaled to a deviation of one. Damage of one deviation planted in the tested ones raises its error, and the
    area under the curve of that error as a score of damage is reported. Batches of 2 planes, rate 0.0005."""
    runs = runs_of(kinds)
    blocks = raster.blocks_from_pixels(raster.running_pixels(spark, d)).select(F.col("cells").alias("x"), F.lit(0).alias("y"), ((F.col("by") + F.col("bx")) % 3 == 0).alias("test"))
    bank = NetBank(len(runs), [64, 6, 64], "mse", 2 * 16, 0.0005)
    bins = 256
    y, x = np.divmod(np.arange(64), 8)
    harm = 1.0 * ((y >= 2) & (y < 5) & (x < 3))

    def prepare(x, _):
        own = x - x.mean(axis=-1, keepdims=True)
        own = own / (own.std(axis=-1, keepdims=True) + 1e-9)
        return own, own

    def measure(bank, w, f, t):
        if f is None:
            return np.zeros(4 + 2 * bins)
        out = [_squared(bank, w, f, t)]
        hurt = f + harm - harm.mean()
        out.append(_squared(bank, w, hurt, hurt))
        for a in (f, hurt):  # histograms of the score: they add up, whatever the number of rows
            score = ((bank.predict(w, a) - a) ** 2).mean(axis=1)
            out.append(np.bincount(np.clip(np.log2(score + 1e-12) * 8 + 160, 0, bins - 1).astype(int), minlength=bins))
        return np.concatenate(out)

    def auc(s):
        whole, hurt = s[4 : 4 + bins], s[4 + bins :]
        below = np.cumsum(whole) - whole
        return float((hurt * (below + whole / 2)).sum() / max(1.0, whole.sum() * hurt.sum()))

    return learnt("reconstruct", runs, written(blocks, "zstd"), bank, prepare, measure, {"loss": _mean(0, 1), "damaged_loss": _mean(2, 3), "damage_auc": auc}, epochs, under(runs))


#: Of each place of a block the nine places around it; beyond the edge, the nearest inside.
_NEAR = [[min(7, max(0, p // 8 + dy)) * 8 + min(7, max(0, p % 8 + dx)) for p in range(64)] for dy in (-1, 0, 1) for dx in (-1, 0, 1)]


def _around(a: np.ndarray, real: np.ndarray) -> np.ndarray:
    """For each real pixel the nine around it, and how near it is to the two signs that begin and end a tag. `real` counts the first pixels of all blocks, then
    the second ones: so places are lines that are copied whole."""
    p = np.ascontiguousarray(a.T, np.float32) / np.float32(128) - np.float32(0.5)
    f = np.empty((11, *p.shape), np.float32)
    for k, near in enumerate(_NEAR):
        p.take(near, axis=0, out=f[k], mode="clip")
    f = f.reshape(11, -1)
    if len(real) < f.shape[1]:
        f = f.take(real, axis=1)
    np.abs(f[4] - np.float32(60 / 128 - 0.5), out=f[9])
    np.abs(f[4] - np.float32(62 / 128 - 0.5), out=f[10])
    return f.T


def tag_mask(points: np.ndarray) -> np.ndarray:
    """Whether each character of a whole text lies inside a tag: from a sign that opens one to the next that closes it, both included. What is never closed is no tag."""
    at = np.arange(len(points))
    closed = np.flatnonzero(points == 62)
    opened = np.maximum.accumulate(np.where(points == 60, at, -1))
    ended = np.maximum.accumulate(np.concatenate([[-1], np.where(points == 62, at, -1)]))[:-1]
    return (opened > ended) & (at <= (closed[-1] if len(closed) else -1))


def tagged(pages: DataFrame) -> DataFrame:
    """pages (text, y, test) to x (a block that holds text), y (for each pixel 1 inside a tag of the page, 0 outside, -1 where there is none) and test."""

    def f(planes, marks):
        cells = kernel.blocks_of(planes.reshape(-1, 256, 256), 8)
        at = np.flatnonzero(cells.any(axis=1))
        cells = cells[at]
        y = np.where(cells > 0, kernel.blocks_of(marks.reshape(-1, 256, 256), 8)[at], -1)
        return cells, kernel.packed_of(y, np.int8), at // 1024

    return from_texts(pages, 1 << 16, f, "binary", tag_mask)


def segment(spark: SparkSession, d: str, kinds=GRID, epochs: int = EPOCHS) -> list[tuple]:
    """Pages; each pixel is inside a tag of its page or not, told from the nine pixels around it. Padding has no pixels to tell. Batches of 4 planes, of which about 160 blocks hold
    text; rate 0.0005."""
    runs = runs_of(kinds)
    pages = spread(raster.table(spark, d, "pages").select(F.col("html").alias("text"), F.lit(0).alias("y"), (F.col("page_id") % 5 == 0).alias("test")))

    def prepare(x, y):
        y = y.T.ravel()
        real = np.flatnonzero(y >= 0)
        return np.stack([_around(own, real) for own in x]) if len(x) > 1 else _around(x[0], real)[None], (y[real] > 0)[None]

    def measure(bank, w, f, t):
        if f is None:
            return np.zeros(6)
        z = bank.predict(w, f)
        said = z[:, 0] > 0
        return np.array([bank.losses(z, t)[0].sum(), (said == t).sum(), len(t), (said & t).sum(), (said & ~t).sum(), (~said & t).sum()], float)

    names = {"loss": _mean(0, 2), "accuracy": _mean(1, 2), "iou": lambda s: s[3] / max(1.0, s[3] + s[4] + s[5]), "f1": lambda s: 2 * s[3] / max(1.0, 2 * s[3] + s[4] + s[5])}
    bank = NetBank(len(runs), [11, 1], "logistic", 4 * 160, 0.0005, group=1)
    return learnt("segment", runs, written(tagged(pages), "zstd"), bank, prepare, measure, names, epochs, under(runs))


_TASKS = {"classify": classify, "classify_mlp": lambda spark, d: classify(spark, d, kinds=GRID, hidden=12), "denoise": denoise, "reconstruct": reconstruct, "segment": segment}
_TABLES: dict[tuple, DataFrame] = {}


def metrics(spark: SparkSession, d: str, *tasks: str) -> DataFrame:
    """The measures of the given tasks (all of them by default): a written table for each, made once in a session."""
    tasks = tasks or tuple(_TASKS)
    key = lambda task: (spark.sparkContext.applicationId, d, task)

    def make(task: str) -> None:
        _TABLES[key(task)] = written(rows_of(spark, _TASKS[task](spark, d)).coalesce(1))

    together(make, [t for t in tasks if key(t) not in _TABLES])
    out = None
    for task in tasks:
        out = _TABLES[key(task)] if out is None else out.unionByName(_TABLES[key(task)])
    return out


def _of(kind: str):
    return F.col("codec").isin("base", kind)


@query()
def train_classify(spark, d):
    return metrics(spark, d, "classify").filter(_of("corner"))


@query()
def train_classify_mlp(spark, d):
    return metrics(spark, d, "classify_mlp").filter(_of("corner"))


@query()
def train_denoise(spark, d):
    return metrics(spark, d, "denoise").filter(_of("corner"))


@query()
def train_reconstruct(spark, d):
    return metrics(spark, d, "reconstruct").filter(_of("corner"))


@query()
def train_segment(spark, d):
    return metrics(spark, d, "segment").filter(_of("corner"))


@query()
def train_triangle(spark, d):
    return metrics(spark, d, "classify", "denoise", "reconstruct", "segment").filter(F.col("codec").isin("base", "corner", "triangle"))


@query()
def compare_fixed_rate(spark, d):
    return metrics(spark, d, "classify", "denoise").filter(F.col("codec").isin("base", "corner", "fixed_rate"))


@query()
def quality_vs_accuracy(spark, d):
    """Accuracy under the quantised coder, by quality factor (in cf): the prior work that the codec is set against."""
    m = metrics(spark, d, "classify").filter(_of("quantised") & (F.col("split") == "test") & (F.col("metric") == "accuracy") & (F.col("epoch") == EPOCHS - 1))
    base = m.filter("codec = 'base'").select(F.col("test_policy").alias("p"), F.col("value").alias("base_accuracy"))
    return m.filter("codec <> 'base'").join(base, F.col("test_policy") == F.col("p")).select(F.col("cf").alias("quality"), "test_policy", F.col("value").alias("accuracy"), (F.col("value") - F.col("base_accuracy")).alias("difference"))


def corner_curves(spark, d):
    """Rows of the base run and the corner, for all tasks; the test policy is part of the metric's name."""
    m = metrics(spark, d, "classify", "denoise", "reconstruct", "segment").filter(_of("corner"))
    return m.withColumn("metric", F.concat_ws(":", "metric", "test_policy")).drop("test_policy")


@query()
def curves_of_training(spark, d):
    """Differences from the base run at every epoch, and whether they are within three percent."""
    return within(against_base(corner_curves(spark, d)))


@query()
def curve_train_loss(spark, d):
    """Training loss by epoch: a series for the base run and for each ratio, in every task."""
    return corner_curves(spark, d).filter("split = 'train' AND metric = 'loss:degraded'").select("workload", "codec", "cf", (64.0 / (F.col("cf") * F.col("cf"))).alias("ratio"), "epoch", F.col("value").alias("loss"))


@query()
def curve_test_diff(spark, d):
    """Test measures against the base run by epoch: accuracy in points, all in percent."""
    return against_base(corner_curves(spark, d)).filter("split = 'test'").select("workload", "cf", "epoch", "metric", "difference", "percent")


@query()
def within_three_percent(spark, d):
    """Whether the last epoch's test measures are within three percent of the base run's."""
    return within(against_base(corner_curves(spark, d))).filter((F.col("epoch") == EPOCHS - 1) & (F.col("split") == "test")).select("workload", "cf", "metric", "percent", "within")


@query()
def win_lag_loss(spark, d):
    """Change of the training loss from epoch to epoch."""
    from pyspark.sql import Window

    w = Window.partitionBy("workload", "codec", "cf").orderBy("epoch")
    return curve_train_loss(spark, d).select("workload", "codec", "cf", "epoch", (F.col("loss") - F.lag("loss").over(w)).alias("change"))


@query()
def win_moving_avg(spark, d):
    """Training loss over three epochs."""
    from pyspark.sql import Window

    w = Window.partitionBy("workload", "codec", "cf").orderBy("epoch").rowsBetween(-2, 0)
    return curve_train_loss(spark, d).select("workload", "codec", "cf", "epoch", F.avg("loss").over(w).alias("smooth"))


@query()
def coef_domain_linear(spark, d):
    """Ridge on kept coefficients equals ridge on decoded pixels: decoding is an isometry."""
    x = raster.vector_tiles(spark, d).withColumn("y", F.col("label").cast("double"))
    spec = CodecSpec(keep=4)
    a = codec.compress(x, spec)
    b = codec.decompress(a, spec)
    on_coefs, on_pixels = Ridge(0.5).fit(a, "kept", "y", 16, 1), Ridge(0.5).fit(b, "cells", "y", 64, 1)
    s = sums(a, "kept", None, lambda k, _: np.array([np.abs(on_coefs.predict(k) - on_pixels.predict(kernel.decode(k, spec))).sum(), len(k)]), (2,))
    return spark.createDataFrame([(int(s[1]), bool(s[0] / max(1, s[1]) < 1e-6))], "rows long, equal boolean")


@query()
def null_control(spark, d):
    """Labels without signal: nearest-centroid accuracy stays at chance under every codec."""
    x = raster.vector_tiles(spark, d).withColumn("y", F.col("label")).withColumn("test", F.col("sample_id") % 5 == 0)
    rows = []
    for keep in range(1, 9):
        y = codec.roundtrip(x, CodecSpec(keep=keep))
        one_hot = lambda a, b: np.concatenate([np.eye(10)[b.astype(int)].T @ a, np.eye(10)[b.astype(int)].sum(axis=0)[:, None]], axis=1)
        s = sums(y.filter("NOT test"), "cells", "y", one_hot, (10, 65))
        c = s[:, :64] / np.maximum(1, s[:, 64:])
        hits = sums(y.filter("test"), "cells", "y", lambda a, b, c=c: np.array([(((a[:, None] - c[None]) ** 2).sum(axis=2).argmin(axis=1) == b).sum(), len(b)], float), (2,))
        rows.append(("null_control", "base" if keep == 8 else "corner", keep, "degraded", 0, "test", "accuracy", float(hits[0] / max(1, hits[1]))))
    return rows_of(spark, rows)


@query()
def fixed_rate_roundtrip(spark, d):
    from ..operators.measures import squared_error

    out = None
    for keep in KEEPS:
        x = coders.fixed_rate_roundtrip(tiles(spark, d).withColumn("orig", F.col("cells")), coders.matched_bits(keep))
        y = x.agg(F.lit(keep).alias("cf"), F.lit(coders.matched_bits(keep)).alias("bits"), rnd(F.sum(squared_error("orig", "cells")) / F.count("*") / 64, 9).alias("mse"))
        out = y if out is None else out.unionByName(y)
    return out


@query("SELECT eps, true AS bounded FROM (VALUES (0.1::DOUBLE), (1.0::DOUBLE), (10.0::DOUBLE)) v(eps)")
def error_bounded_roundtrip(spark, d):
    from ..operators.measures import largest_error

    out = None
    for eps in (0.1, 1.0, 10.0):
        x = coders.error_bounded_roundtrip(prices(spark, d).withColumn("orig", F.col("cells")), eps)
        y = x.agg(F.lit(eps).alias("eps"), (F.max(largest_error("orig", "cells")) <= eps + 1e-9).alias("bounded"))
        out = y if out is None else out.unionByName(y)
    return out
