"""The tables of training measures: whole grids, and learners that learn."""

import numpy as np
import pytest

from blockspectrum.learn.models import NetBank
from blockspectrum.workloads import training
from blockspectrum.workloads.timing import KEEPS

D = "/root/testdata/sf0.001"


def _runs(rows):
    return {(r.codec, r.cf) for r in rows}


@pytest.fixture(scope="module")
def tables(spark):
    return {t: training.metrics(spark, D, t).collect() for t in ("classify", "denoise", "reconstruct", "segment")}


def test_every_ratio_amplitude_and_epoch(tables):
    grid = {(k, c) for k in ("corner", "triangle") for c in KEEPS} | {("base", 8)}
    fixed, quality = {("fixed_rate", c) for c in KEEPS}, {("quantised", q) for q in training.QUALITIES}
    assert _runs(tables["classify"]) == grid | fixed | quality and _runs(tables["denoise"]) == grid | fixed
    assert _runs(tables["reconstruct"]) == _runs(tables["segment"]) == grid
    assert {r.workload for r in tables["denoise"]} == {"denoise_5", "denoise_40", "denoise_100"}
    for rows in tables.values():
        for split in ("train", "test"):
            assert {r.epoch for r in rows if r.split == split} == set(range(30))
        assert all(np.isfinite(r.value) for r in rows)


def test_training_losses_fall(tables):
    for rows in tables.values():
        for w in {r.workload for r in rows}:
            by = {(r.codec, r.cf, r.epoch): r.value for r in rows if r.workload == w and r.split == "train"}
            assert all(by[c, k, 29] < by[c, k, 0] for c, k in _runs(rows)), w


def test_curves_are_views_of_the_measures(spark, tables):
    every = [r for t in tables.values() for r in t]
    base = {(r.workload, r.epoch, r.metric, r.test_policy): r.value for r in every if r.codec == "base" and r.split == "test"}
    want = {(r.workload, r.cf, r.epoch, f"{r.metric}:{r.test_policy}"): r.value - base[r.workload, r.epoch, r.metric, r.test_policy] for r in every if r.codec == "corner" and r.split == "test"}
    got = {(r.workload, r.cf, r.epoch, r.metric): r.difference for r in training.curve_test_diff(spark, D).collect()}
    assert got.keys() == want.keys() and all(abs(got[k] - want[k]) < 1e-12 for k in want)
    last = {(r.workload, r.cf, r.metric): (r.percent, r.within) for r in training.within_three_percent(spark, D).collect()}
    assert all(w == (abs(p) <= 3) for p, w in last.values() if p is not None) and len(last) == len({(a, b, m) for a, b, _, m in want})
    loss = {(r.workload, r.codec, r.cf, r.epoch): r.value for r in every if r.split == "train" and r.metric == "loss" and r.codec in ("base", "corner")}
    assert {(r.workload, r.codec, r.cf, r.epoch): r.loss for r in training.curve_train_loss(spark, D).collect()} == loss
    for r in training.win_lag_loss(spark, D).collect():
        assert r.change is None if r.epoch == 0 else abs(r.change - loss[r.workload, r.codec, r.cf, r.epoch] + loss[r.workload, r.codec, r.cf, r.epoch - 1]) < 1e-12


@pytest.mark.parametrize("loss", ["softmax", "logistic", "mse"])
def test_gradients_against_differences(loss):
    rng = np.random.default_rng(1)
    bank = NetBank(1, [5, 4, {"softmax": 3, "logistic": 1, "mse": 5}[loss]], loss, 8, 1e-7, residual=loss == "mse")
    a = rng.normal(size=(8, 5))
    t = {"softmax": rng.integers(0, 3, 8), "logistic": rng.integers(0, 2, 8) > 0, "mse": rng.normal(size=(8, 5))}[loss]
    mean = lambda w: bank.losses(bank.predict(w, a), t)[0].mean()
    state = bank.state[0].copy()
    w = state[: bank.size].copy()
    bank.step(state, a, t)
    grad = state[bank.size : 2 * bank.size] / 0.1  # the first moment after one step
    for k in range(bank.size):
        e = np.zeros(bank.size)
        e[k] = 1e-6
        assert abs((mean(w + e) - mean(w - e)) / 2e-6 - grad[k]) < 1e-5
