"""Kernels against brute force, the worked examples, and the negative controls."""

import numpy as np
import pytest

from nearcast.functions import gp, kernels, mixing
from nearcast.functions.forecaster import Forecaster, replay
from nearcast.operators import tiles
from nearcast.params import Params


def warp(q, c, rho):
    d = len(q)
    m = np.full((d + 1, d + 1), np.inf)
    m[0, 0] = 0
    for i in range(1, d + 1):
        for j in range(max(1, i - rho), min(d, i + rho) + 1):
            m[i, j] = (q[i - 1] - c[j - 1]) ** 2 + min(m[i - 1, j], m[i - 1, j - 1], m[i, j - 1])
    return m[d, d]


def test_banded_distance():
    r = np.random.default_rng(0)
    assert kernels.banded_block(np.array([1.0, 2, 3, 4]), np.array([[1.0, 3, 3, 5]]), 1)[0] == 2
    for _ in range(40):
        d, rho = int(r.integers(1, 12)), int(r.integers(0, 14))
        q, s = r.integers(0, 5, d).astype(float), r.integers(0, 5, (7, d)).astype(float)
        want = [warp(q, x, rho) for x in s]
        assert kernels.banded_block(q, s, rho).tolist() == want
        cut = kernels.banded_block(q, s, rho, 6.0)
        assert all(a == b or (np.isinf(a) and b > 6) for a, b in zip(cut, want))


def test_worked_examples():
    assert tiles.chains(9, 3) == [[0, 3, 6], [1, 4], [2, 5]]
    assert tiles.chains(6, 3) == [[0, 3], [1], [2]]
    assert tiles.align(3, 0, 6, 3) == 6 and tiles.align(3 + 0, 0, 9, 3) == 3
    for w in (2, 3, 5):
        for d in range(w, 4 * w):
            seen = set()
            for r in range(12):
                for b in range(w):
                    t = tiles.align(r, b, d, w)
                    assert ((t + d) % w, (t + d) // w - 1) == (b, r)
                    seen.add(t)
            assert len(seen) == 12 * w


def test_maximum_belongs_outside_the_sum():
    q, c, w = np.array([2.0, 0, 1, 0, 0, 0, 0, 2]), np.array([2.0, 2, 2, 2, 1, 0, 2, 2]), 4
    (ql, qh), (cl, ch) = kernels.running_envelope(q, 1), kernels.running_envelope(c, 1)
    a, b = kernels.excess(c, ql, qh), kernels.excess(q, cl, ch)
    wrong = sum(max(a[i : i + w].sum(), b[i : i + w].sum()) for i in (0, 4))
    assert wrong == 7 > warp(q, c, 1) == 6 >= max(a.sum(), b.sum())


def test_envelopes_of_a_tile_alone_are_no_bound():
    q, c = np.array([2.0, 2, 2, 2, 1, 1, 0, 1]), np.array([1.0, 1, 1, 0, 1, 2, 0, 1])
    local = sum(kernels.excess(c[i : i + 4], *kernels.running_envelope(q[i : i + 4], 1)).sum() for i in (0, 4))
    assert local == 8 > warp(q, c, 1) == 6 >= kernels.excess(c, *kernels.running_envelope(q, 1)).sum()


def test_literal_threshold_loses_a_neighbour():
    lb, dist = np.array([0.0, 1, 6]), np.array([10.0, 5, 7])
    of = lambda i: dist[i]
    assert kernels.threshold(lb, of, 2, "kth_bound_literal", None) == 5
    assert kernels.threshold(lb, of, 2, "bound", None) == 10


@pytest.mark.parametrize("seed", range(8))
def test_sliding_index_bounds_and_finds_all(seed):
    r = np.random.default_rng(seed)
    rho, w = int(r.integers(0, 4)), int(r.integers(2, 5))
    lengths, k = (w + 3, 2 * w + 4, 4 * w), 3
    far, c, n0 = max(lengths), r.integers(0, 6, 110).astype(float), 90
    ix = kernels.TileIndex(c[:n0].copy(), rho, w)
    ix.build(c[n0 - far : n0], n0 - 1)
    for known in range(n0, n0 + 10):
        lb, probe = ix.bounds(lengths), c[known - far : known]
        for d in lengths:
            own = np.maximum(*lb[d])
            dist = np.array([warp(probe[-d:], c[t : t + d], rho) for t in range(known - d + 1)])
            assert (own <= dist + 1e-9).all()
            args = (c[:known], probe, d, k, known - d - 2, rho)
            a, b, e = kernels.knn(*args, own), kernels.knn(*args), kernels.cascade(*args)
            assert a[0].tolist() == b[0].tolist() == e[0].tolist() and a[1].tolist() == b[1].tolist()
            direct = np.maximum(*kernels.direct_bounds(c[:known], probe, d, rho))
            assert (direct <= dist + 1e-9).all()
        ix.slide(c[known])


def test_leave_one_out_by_hand_and_gradient():
    r = np.random.default_rng(1)
    x, y, th = r.normal(size=(12, 5)), r.normal(size=12), np.array([0.1, 0.3, -0.5])
    s = gp.squared_distances(x, x)
    k = gp.covariance(s, th)
    want = 0.0
    for i in range(12):
        o = [j for j in range(12) if j != i]
        inv = np.linalg.inv(k[np.ix_(o, o)])
        m, v = k[i, o] @ inv @ y[o], k[i, i] - k[i, o] @ inv @ k[o, i]
        want += -0.5 * np.log(2 * np.pi * v) - (y[i] - m) ** 2 / 2 / v
    value, grad = gp.loo_grad(th, s, y)
    assert value == pytest.approx(want) == pytest.approx(gp.loo(th, s, y))
    step = 1e-5 * np.eye(3)
    assert grad == pytest.approx([(gp.loo(th + e, s, y) - gp.loo(th - e, s, y)) / 2e-5 for e in step], abs=1e-5)
    best = gp.fit_first(s, y)
    assert gp.loo(best, s, y) >= max(gp.loo(t, s, y) for t in gp.seeds(s, y)) - 1e-9


def test_equal_outcomes_and_one_neighbour():
    mu, var, _ = gp.cell(np.zeros(3), np.ones((4, 3)), np.full(4, 2.0), None, 5, 10, 1e-6)
    assert np.isfinite(mu) and var >= 1e-6
    assert np.isfinite(gp.cell(np.zeros(3), np.ones((1, 3)), np.ones(1), None, 5, 10, 1e-6)[0])


def test_grid_of_weights():
    for n in (4, 9):
        eta = 0.5 / n
        for kappa in (1, 2, n - 1):
            w = mixing.recovery(eta, kappa)
            assert w / (1 + kappa * w) == pytest.approx(eta)
    r = np.random.default_rng(2)
    g = mixing.Grid(9)
    p = []
    for _ in range(20):
        ll = r.normal(size=9)
        g.reweigh(ll)
        p.append(mixing.shares(ll))
    t = len(p)
    closed = 2.0**-t / 9 + sum(2.0 ** -(t - i) * x for i, x in enumerate(p))
    assert g.w == pytest.approx(closed)
    g.reweigh(np.full(9, -np.inf))
    assert g.w == pytest.approx(closed)  # nothing can be told: weights stay
    for _ in range(200):
        g.reweigh(r.normal(size=9) * 4)
        g.turn()
        assert g.w.sum() == pytest.approx(1) and g.awake.any() and (g.w[~g.awake] == 0).all() and (g.nap >= 1).all()


def test_naps_double_on_relapse_and_halve_awake():
    g = mixing.Grid(2)
    bad = np.array([0.0, -60.0])
    slept = []
    for _ in range(60):
        g.reweigh(np.where(g.awake, bad, np.nan))
        g.turn()
        slept.append(not g.awake[1])
    assert g.nap[1] >= 8 and sum(slept) > 40
    for _ in range(30):
        g.reweigh(np.where(g.awake, 0.0, np.nan))
        g.turn()
    assert g.nap[1] == 1 and g.awake.all()


def test_short_history_falls_back():
    p = Params(rho=2, omega=4, lengths=(8, 16), ks=(2, 4))
    out = list(replay(np.arange(6.0), 1, 5, p))
    assert len(out) == 5 and all(n == 0 and np.isfinite(mu) for _, _, mu, _, n in out)


def test_delayed_truth_is_scored_when_it_arrives():
    p = Params(rho=1, omega=4, lengths=(8,), ks=(2, 4), horizons=(1, 3))
    f = Forecaster(p)
    f.load(np.sin(np.arange(60.0)))
    before = {h: g.w.copy() for h, g in f.grids.items()}
    f.tick(0.3)
    assert set(f.pending) == {(61, 1), (63, 3)}
    f.tick(0.2)
    assert (61, 1) not in f.pending and (63, 3) in f.pending and (f.grids[3].w == before[3]).all()
