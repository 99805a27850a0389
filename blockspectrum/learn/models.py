"""Small learners for what a codec does to training: sums on the executors, solutions on the driver.

Every model is fitted from sums that have a size of their own (features squared, classes, hidden units), whatever the
number of rows: a partition adds up its rows in numpy and sends one row. Learners of several epochs read a degraded
training set that is written once, since codecs are deterministic.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.kernel import matrix_of, unpacked


def sums(df: DataFrame, x: str, y: str | None, f: Callable[[np.ndarray, np.ndarray | None], np.ndarray], shape: tuple[int, ...]) -> np.ndarray:
    """Sum over all rows of f(features, targets); one row leaves each partition, and they add up in a tree of one level."""
    size = int(np.prod(shape))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(size)
        for batch in batches:
            if len(batch):
                a = matrix_of(batch.column(0))
                b = None if y is None else (matrix_of(batch.column(1)) if pa.types.is_list(batch.column(1).type) else batch.column(1).to_numpy(zero_copy_only=False))
                total += f(a, b).ravel()
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(size)), pa.array(total)], ["k", "v"])

    parts = df.select(*[c for c in (x, y) if c]).mapInArrow(run, "k long, v double")
    got = parts.groupBy("k").agg(F.sum("v").alias("v")).toArrow()
    out = np.zeros(size)
    out[got.column("k").to_numpy()] = got.column("v").to_numpy()
    return out.reshape(shape)


#: Most bytes of partitions' sums that the driver gathers; beyond, they are added up in a shuffle before.
MOST_GATHERED = 64 << 20


def added(parts: DataFrame, size: int) -> np.ndarray:
    """Sum of the packed doubles in v, one row a partition; what reaches the driver is bounded, whatever the number of partitions."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(size)
        for batch in batches:
            for v in batch.column(0):
                total += np.frombuffer(v.as_py())
        yield pa.RecordBatch.from_arrays([pa.array([total.tobytes()], pa.binary())], ["v"])

    most = max(1, MOST_GATHERED // (8 * size))
    if parts.rdd.getNumPartitions() > most:
        parts = parts.repartition(most).mapInArrow(run, "v binary")
    total = np.zeros(size)
    for v in parts.toArrow().column("v"):
        total += np.frombuffer(v.as_py())
    return total


def _with_one(a: np.ndarray) -> np.ndarray:
    return np.concatenate([a, np.ones((len(a), 1))], axis=1)


class Ridge:
    """Least squares with an L2 penalty, for one or more targets."""

    def __init__(self, penalty: float = 1e-3):
        self.penalty = penalty

    def fit(self, df: DataFrame, x: str, y: str, features: int, targets: int) -> Ridge:
        n = features + 1

        def f(a: np.ndarray, b: np.ndarray) -> np.ndarray:
            a, b = _with_one(a), b.reshape(len(a), -1)
            return np.concatenate([a.T @ a, a.T @ b], axis=1)

        s = sums(df, x, y, f, (n, n + targets))
        reg = self.penalty * np.eye(n)
        reg[-1, -1] = 0
        self.w = np.linalg.solve(s[:, :n] + reg, s[:, n:])
        return self

    def predict(self, a: np.ndarray) -> np.ndarray:
        return _with_one(a) @ self.w


class NetBank:
    """Several networks of one shape, one for each slice of the features, learning in the same jobs by mini-batches.

    In an epoch each partition steps through its rows, `batch` at a time, with Adam from the common state; the states that
    partitions end with are averaged by rows. What leaves a partition has a fixed size: parameters, moments, sums. Losses
    of the test rows are taken in the same pass, under the weights that the epoch starts with.
    """

    def __init__(self, models: int, sizes: list[int], loss: str, batch: int, rate: float, residual: bool = False, seed: int = 3, group: int | None = None):
        rng = np.random.default_rng(seed)
        self.shapes = [(a + 1, b) for a, b in zip(sizes[:-1], sizes[1:])]
        first = []
        for k, (a, b) in enumerate(self.shapes):
            last = k == len(self.shapes) - 1
            first.append(rng.normal(0, (0.02 if residual and last else 1 / np.sqrt(a)) if len(sizes) > 2 else 0, (a, b)))
            first[-1][-1] = 0  # biases
        flat = np.concatenate([m.ravel() for m in first])
        self.size = len(flat)
        # of each model: weights, first and second moments, steps; all start alike
        self.state = np.tile(np.concatenate([flat, np.zeros(2 * self.size), [0.0]]), (models, 1))
        self.loss, self.batch, self.rate, self.residual = loss, batch, rate, residual
        # models that step in one batched product: so many that a layer's values stay in a core's cache
        self.group = group or max(1, (1 << 17) // (batch * max(sizes)))

    def layers(self, w: np.ndarray, a: np.ndarray) -> tuple[list[np.ndarray], list[np.ndarray]]:
        """w: weights, a: rows of features; both may have a leading axis of models. The products have the features' precision."""
        ms, at, w = [], 0, w.astype(a.dtype, copy=False)
        for r, c in self.shapes:
            ms.append(w[..., at : at + r * c].reshape(*w.shape[:-1], r, c))
            at += r * c
        outs = [a]
        for k, m in enumerate(ms):
            z = outs[-1] @ m[..., :-1, :] + m[..., -1:, :]
            outs.append(np.maximum(z, 0) if k < len(ms) - 1 else z)
        if self.residual:
            outs[-1] = outs[-1] + a
        return ms, outs

    def predict(self, w: np.ndarray, a: np.ndarray) -> np.ndarray:
        return self.layers(w, a)[1][-1]

    def losses(self, z: np.ndarray, t: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Loss of each row, and its gradient by the output."""
        if self.loss == "softmax":
            e = np.exp(z - z.max(axis=-1, keepdims=True))
            g = e / e.sum(axis=-1, keepdims=True)
            at = np.broadcast_to(t, z.shape[:-1])[..., None]
            own = np.take_along_axis(g, at, axis=-1)
            np.put_along_axis(g, at, own - 1, axis=-1)
            return -np.log(np.maximum(own[..., 0], 1e-12)), g
        if self.loss == "logistic":
            z, t = z[..., 0], t.astype(z.dtype)
            return np.logaddexp(z.dtype.type(0), z) - t * z, (0.5 * (1 + np.tanh(z / 2)) - t)[..., None]
        return ((z - t) ** 2).mean(axis=-1), 2 * (z - t) / z.shape[-1]

    def step(self, state: np.ndarray, a: np.ndarray, t: np.ndarray) -> np.ndarray:
        """One Adam step in place, of one model or of several along a leading axis; the summed loss of each before it."""
        n = self.size
        w, m, v = state[..., :n], state[..., n : 2 * n], state[..., 2 * n : 3 * n]
        ms, outs = self.layers(w, a)
        each, g = self.losses(outs[-1], t)
        g = g / g.dtype.type(a.shape[-2])
        grads = []
        for k in range(len(ms) - 1, -1, -1):
            grads.append(np.concatenate([outs[k].swapaxes(-1, -2) @ g, g.sum(axis=-2, keepdims=True)], axis=-2))
            if k:
                g = (g @ ms[k][..., :-1, :].swapaxes(-1, -2)) * (outs[k] > 0)
        grad = np.concatenate([x.reshape(*x.shape[:-2], -1) for x in grads[::-1]], axis=-1)
        state[..., -1] += 1
        steps = state[..., -1:]
        m *= 0.9
        m += 0.1 * grad
        v *= 0.999
        v += 0.001 * grad * grad
        w -= self.rate * (m / (1 - 0.9**steps)) / (np.sqrt(v / (1 - 0.999**steps)) + 1e-8)
        return each.sum(axis=-1, dtype=float)

    def epoch(self, df: DataFrame, prepare: Callable, measure: Callable, measures: int, learn: bool = True, under: Callable | None = None) -> tuple[np.ndarray, np.ndarray]:
        """df: x (all slices, one after another), y (a number, a list or packed bytes), test. With `under`, x has the common values and under(some rows) makes
        models x rows x values of them, batch by batch, so that what only repeats them is never stored. prepare(x slices: models x rows x values, y) gives features and targets, both with the models' axis
        first (of 1 where targets are common); measure(bank, weights, features, targets) gives sums for one model. Returns the mean train loss of each model,
        and the sums over test rows: models x (own slice, first slice) x measures."""
        models, state, bank, group = len(self.state), self.state, self, self.group
        wide = self.state.shape[1]

        def slices(x: np.ndarray) -> np.ndarray:
            return x.reshape(len(x), models, -1).swapaxes(0, 1) if under is None else under(x)

        def targets(column: pa.Array) -> np.ndarray:
            if pa.types.is_binary(column.type):
                return unpacked(column, np.int8)
            return matrix_of(column) if pa.types.is_list(column.type) else column.to_numpy(zero_copy_only=False)

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            own, rows, lost = state.copy(), 0, np.zeros((models, 2))
            told = np.zeros((models, 2, measures))
            for batch in batches:
                n = len(batch)
                if not n:
                    continue
                x = unpacked(batch.column(0)).reshape(n, -1)
                y = targets(batch.column(1))
                test = batch.column(2).to_numpy(zero_copy_only=False).astype(bool)
                held, kept = np.flatnonzero(test), np.flatnonzero(~test)
                some = max(bank.batch, 512)
                for lo in range(0, len(held), some):
                    at = held[lo : lo + some]
                    a = slices(x[at])
                    for r in range(models):
                        f, t = prepare(a[r][None], y[at])
                        told[r, 0] += measure(bank, state[r, : bank.size], f[0], t[0])
                        raw = (f[0], t[0]) if r == 0 else raw  # noqa: F821
                        told[r, 1] += measure(bank, state[r, : bank.size], *raw)
                for lo in range(0, len(kept) if learn else 0, bank.batch):
                    at = kept[lo : lo + bank.batch]
                    a, b = slices(x[at]), y[at]
                    for r in range(0, models, group):
                        f, t = prepare(a[r : r + group], b)
                        if f.shape[1]:
                            lost[r : r + group, 0] += bank.step(own[r : r + group], f, t)
                            lost[r : r + group, 1] += f.shape[1]
                rows += len(kept)
            if not rows and not told.any():
                return
            flat = np.concatenate([(own * rows).ravel(), [rows], lost.ravel(), told.ravel()])
            yield pa.RecordBatch.from_arrays([pa.array([flat.tobytes()], pa.binary())], ["v"])

        size = models * wide + 1 + 2 * models + 2 * models * measures
        flat = added(df.select("x", "y", "test").mapInArrow(run, "v binary"), size)
        cut = np.cumsum([models * wide, 1, 2 * models])
        total, rows, lost, told = np.split(flat, cut)
        if learn and rows[0]:
            self.state = total.reshape(models, wide) / rows[0]
        lost = lost.reshape(models, 2)
        return lost[:, 0] / np.maximum(1, lost[:, 1]), told.reshape(models, 2, measures)
