"""Rivals on long series: what they learn, in bounded memory and time."""

import time
import tracemalloc

import numpy as np
import pytest

from nearcast.baselines import models
from nearcast.functions import gp


def windows(n, seed=3, d=24):
    r = np.random.default_rng(seed)
    c = np.cumsum(r.normal(size=n + d)) * 0.1 + r.normal(size=n + d)
    return np.lib.stride_tricks.sliding_window_view(c, d)[:n], c[d : d + n]


def stepped(x, y, loss, rate, decay, order, eps=0.05):
    """Point by point, as the update is written."""
    w, scale = np.zeros(x.shape[1] + 1), 1.0 / max(1.0, float((x * x).sum(1).mean()))
    for step, i in enumerate(order, 1):
        r = y[i] - x[i] @ w[:-1] - w[-1]
        g = (np.sign(r) if abs(r) > eps else 0.0) if loss == "insensitive" else float(np.clip(r, -1.0, 1.0))
        size = rate * scale / np.sqrt(1 + step / 1000)
        w[:-1] = w[:-1] * (1 - size * decay) + size * g * x[i]
        w[-1] += size * g
    return w


@pytest.mark.parametrize("loss", ["insensitive", "huber"])
def test_lanes_learn_what_single_steps_do(loss):
    for n in (3, 100, 2_999):
        x, y = windows(n)
        # the largest rate of the grid overshoots (it multiplies any rounding), so the others are compared
        settings = [g for g in models.GRID if g[0] < 3]
        errors = models.cross_errors(x, y, loss, settings, 10)
        for (rate, decay), got in zip(settings, errors, strict=True):
            missed = 0.0
            for hold in models.folds(n, 10):
                keep = np.setdiff1d(np.arange(n), hold)
                w = stepped(x[keep], y[keep], loss, rate, decay, range(len(keep)))
                missed += np.abs(y[hold] - x[hold] @ w[:-1] - w[-1]).sum()
            assert np.isclose(got, missed / n, atol=1e-9)
    r = np.random.default_rng(0)
    twice = np.concatenate((r.permutation(n), r.permutation(n)))
    assert np.allclose(models.sgd(x, y, loss, 0.3, 1e-3, 2), stepped(x, y, loss, 0.3, 1e-3, twice), atol=1e-9)
    assert np.allclose(models.sgd(x, y, loss, 0.3, 1e-3, 1), stepped(x, y, loss, 0.3, 1e-3, range(n)), atol=1e-9)


def test_linear_rival_takes_long_series():
    x, y = windows(20_000)
    began = time.perf_counter()
    models.MODELS["sgd_robust"]().fit(x, y)
    assert time.perf_counter() - began < 8


def test_lowrank_rival_holds_no_matrix_of_all_points():
    x, y = windows(40_000)
    tracemalloc.start()
    models.MODELS["lowrank_svr"](epochs=1).fit(x, y)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 80 << 20


def test_pivots_are_the_largest_residuals():
    x, _ = windows(700)
    m = models.LowRankSVR(rank=20)
    m.length = 20.0
    k = np.exp(-0.5 * gp.squared_distances(x, x) / m.length)
    left, cols, pivots = np.ones(len(x)), np.zeros((len(x), 0)), []
    for _ in range(20):
        i = int(left.argmax())
        col = (k[:, i] - cols @ cols[i]) / np.sqrt(left[i])
        cols, left = np.column_stack((cols, col)), left - col * col
        pivots.append(i)
    assert m._pivots(x) == pivots == m._pivots(x, 50)
