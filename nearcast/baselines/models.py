"""Rival forecasters of one sensor's series.

``fit(x, y)`` takes lagged windows and outcomes (offline) or is empty (online); ``predict(x)``
gives means and variances. Hyperparameters that the experiments choose by cross-validation are
chosen here by ``grid_search`` over folds; regressors without a density get the variance of a
Laplace law fitted to cross-validation residuals.
"""

from __future__ import annotations

import numpy as np

from nearcast.functions import gp, kernels


def folds(n: int, k: int) -> list[np.ndarray]:
    return np.array_split(np.arange(n), min(k, n)) if n else []


def laplace_variance(residuals: np.ndarray, floor: float = 1e-6) -> float:
    """Twice the squared mean absolute residual."""
    return max(2 * float(np.abs(residuals).mean()) ** 2, floor) if len(residuals) else 1.0


def _rbf_theta(x: np.ndarray, y: np.ndarray, rng: np.random.Generator, subset: int = 64) -> np.ndarray:
    """Parameters by leave-one-out likelihood of ``subset`` random windows."""
    pick = rng.permutation(len(y))[:subset]
    return gp.fit_first(gp.squared_distances(x[pick], x[pick]), y[pick], 15)


class ProjectedGP:
    """Sequential Gaussian process whose posterior is projected on an active set of bounded size.

    Points come one by one. One that is novel given the set (its variance there is not small) joins
    it while there is room, with its exact posterior; any other updates the posterior over the
    set's values through its projection on the set.
    """

    def __init__(self, active: int = 32, seed: int = 0, novel: float = 1e-2, subset: int = 64) -> None:
        self.active, self.seed, self.novel, self.subset = active, seed, novel, subset

    def fit(self, x: np.ndarray, y: np.ndarray) -> ProjectedGP:
        self.theta = _rbf_theta(x, y, np.random.default_rng(self.seed), self.subset)
        amp, length, noise = np.exp(2 * self.theta)
        self.k = lambda a, b: amp * np.exp(-0.5 * gp.squared_distances(a, b) / length)
        self.amp, self.noise = amp, noise
        self.b, self.kb_inv = x[:0], np.zeros((0, 0))
        self.mean, self.cov = np.zeros(0), np.zeros((0, 0))
        lo = 0
        while lo < len(x):
            # projections of a run of points are made at once, until one of them joins the set
            cross = self.k(x[lo : lo + 512], self.b)
            proj = cross @ self.kb_inv
            left = amp - np.einsum("ij,ij->i", proj, cross)
            joins = np.flatnonzero(left > self.novel * amp) if len(self.b) < self.active else np.zeros(0, np.int64)
            stop = int(joins[0]) if len(joins) else len(cross)
            for a, target in zip(proj[:stop], y[lo : lo + stop], strict=True):
                self._update(a, float(target))
            lo += stop
            if len(joins):
                self._join(x[lo], proj[stop], float(left[stop]))
                self._update(np.eye(len(self.b))[-1], float(y[lo]))
                lo += 1
        return self

    def _update(self, a: np.ndarray, target: float) -> None:
        ca = self.cov @ a
        gain = ca / (float(a @ ca) + self.noise)
        self.mean = self.mean + gain * (target - float(a @ self.mean))
        self.cov = self.cov - np.outer(gain, ca)

    def _join(self, point: np.ndarray, a: np.ndarray, left: float) -> None:
        """One more value beside the set's, and the inverse of the larger prior by its blocks."""
        n = len(self.b)
        cross = self.cov @ a
        cov = np.empty((n + 1, n + 1))
        cov[:n, :n], cov[:n, n], cov[n, :n], cov[n, n] = self.cov, cross, cross, float(a @ cross) + left
        inv = np.empty((n + 1, n + 1))
        inv[:n, :n], inv[:n, n], inv[n, :n], inv[n, n] = self.kb_inv + np.outer(a, a) / left, -a / left, -a / left, 1 / left
        self.mean = np.append(self.mean, float(a @ self.mean))
        self.b, self.cov, self.kb_inv = np.vstack((self.b, point)), cov, inv

    def predict(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        kx = self.k(x, self.b)
        a = kx @ self.kb_inv
        var = self.amp + self.noise - np.einsum("ij,ij->i", a, kx) + np.einsum("ij,jk,ik->i", a, self.cov, a)
        return a @ self.mean, np.maximum(var, 1e-6)


class InducingGP:
    """Variational sparse Gaussian process: inducing inputs, chosen parameters maximise its bound.

    The data enter through sums of k k' and k y only, so that they can also be gathered in parts.
    """

    def __init__(self, inducing: int = 32, seed: int = 0) -> None:
        self.inducing, self.seed = inducing, seed

    def _sums(self, x, y, theta):
        amp, length, _ = np.exp(2 * theta)
        kx = amp * np.exp(-0.5 * gp.squared_distances(x, self.z) / length)
        return kx.T @ kx, kx.T @ y, float(y @ y), len(y)

    def bound(self, theta: np.ndarray, sums) -> float:
        amp, length, noise = np.exp(2 * theta)
        a, b, yy, n = sums
        m = len(self.z)
        kz = amp * np.exp(-0.5 * gp.squared_distances(self.z, self.z) / length) + 1e-6 * amp * np.eye(m)
        s = kz + a / noise
        _, ld_z = np.linalg.slogdet(kz)
        _, ld_s = np.linalg.slogdet(s)
        fit = yy / noise - float(b @ np.linalg.solve(s, b)) / noise**2
        trace = (n * amp - float(np.trace(np.linalg.solve(kz, a)))) / noise
        return -0.5 * (n * np.log(2 * np.pi * noise) + ld_s - ld_z + fit + trace)

    def fit(self, x: np.ndarray, y: np.ndarray) -> InducingGP:
        rng = np.random.default_rng(self.seed)
        self.z = x[np.sort(rng.permutation(len(x))[: self.inducing])]
        start = _rbf_theta(x, y, rng)
        best = (-np.inf, start, None)
        for dl in (-0.5, 0.0, 0.5):
            for dn in (-0.5, 0.0, 0.5):
                theta = start + np.array([0, dl, dn])
                sums = self._sums(x, y, theta)
                value = self.bound(theta, sums)
                if value > best[0]:
                    best = (value, theta, sums)
        self.theta, sums = best[1], best[2] or self._sums(x, y, start)
        amp, length, noise = np.exp(2 * self.theta)
        kz = amp * np.exp(-0.5 * gp.squared_distances(self.z, self.z) / length) + 1e-6 * amp * np.eye(len(self.z))
        self.s_inv, self.kz_inv = np.linalg.inv(kz + sums[0] / noise), np.linalg.inv(kz)
        self.coef = self.s_inv @ sums[1] / noise
        return self

    def predict(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        amp, length, noise = np.exp(2 * self.theta)
        k = amp * np.exp(-0.5 * gp.squared_distances(x, self.z) / length)
        var = amp + noise - np.einsum("ij,jk,ik->i", k, self.kz_inv - self.s_inv, k)
        return k @ self.coef, np.maximum(var, 1e-6)


#: Points whose features are held at once, and of these, points whose updates are made from one matrix of inner products.
BLOCK, RUN = 2_048, 32


def _steps(x: np.ndarray, y: np.ndarray, w: np.ndarray, size: np.ndarray, decay: np.ndarray, loss: str, eps: float) -> np.ndarray:
    """Weights (a row a lane, bias last) after one step a point; ``size`` (a row a point) is 0 where a lane skips it.

    Within a run weights are (shrink so far) * (start + sum of steps), so that a step changes the
    later points' products by inner products alone.
    """
    v, bias = w[:, :-1], w[:, -1]
    shrink = np.cumprod(1 - size * decay, axis=0)
    before = np.concatenate((np.ones((1, len(w))), shrink[:-1]))
    inner = x @ x.T
    if len(w) == 1:
        products, coefs, b = x @ v[0], np.zeros(len(y)), float(bias[0])
        for i, (target, s, a, f) in enumerate(zip(y.tolist(), before[:, 0].tolist(), size[:, 0].tolist(), shrink[:, 0].tolist(), strict=True)):
            r = target - s * float(products[i]) - b
            g = ((r > 0) - (r < 0) if abs(r) > eps else 0) if loss == "insensitive" else max(-1.0, min(1.0, r))
            if g and a:
                coefs[i] = c = a * g / f
                b += a * g
                products[i + 1 :] += c * inner[i, i + 1 :]
        return np.append(shrink[-1] * (v[0] + coefs @ x), b)[None]
    products, coefs, bias = x @ v.T, np.zeros((len(y), len(w))), bias.copy()
    by = size / shrink
    for i in range(len(y)):
        r = y[i] - before[i] * products[i] - bias
        g = np.sign(r) * (np.abs(r) > eps) if loss == "insensitive" else np.minimum(np.maximum(r, -1.0), 1.0)
        coefs[i] = by[i] * g
        bias += size[i] * g
        products[i + 1 :] += inner[i, i + 1 :, None] * coefs[i]
    return np.column_stack((shrink[-1][:, None] * (v + coefs.T @ x), bias))


def squares(x: np.ndarray, of, lo: int, hi: int) -> float:
    """Sum of the squares of rows ``lo`` to ``hi``, block by block: ``x`` may be a view of overlapping windows."""
    blocks = (of(x[at : min(hi, at + BLOCK)]) for at in range(lo, hi, BLOCK))
    return sum(float(np.einsum("ij,ij->", b, b)) for b in blocks)


def sgd(x: np.ndarray, y: np.ndarray, loss: str, rate: float, decay: float, epochs: int, eps: float = 0.05, seed: int = 0, w: np.ndarray | None = None, features=None) -> np.ndarray:
    """Linear weights (bias last) by stochastic subgradients of the insensitive or the Huber loss.

    ``features`` maps rows of ``x`` to what is learnt from, a block at a time, so that no whole matrix of them is held.
    """
    of = features or (lambda rows: rows)
    rng = np.random.default_rng(seed)
    n = len(y)
    scale = 1.0 / max(1.0, squares(x, of, 0, n) / max(1, n))
    w = np.zeros((1, of(x[:1]).shape[1] + 1)) if w is None else w[None]
    step = 0
    for _ in range(epochs):
        order = rng.permutation(n) if epochs > 1 else None
        for lo in range(0, n, BLOCK):
            take = slice(lo, lo + BLOCK) if order is None else order[lo : lo + BLOCK]
            fx, fy = of(x[take]), y[take]
            size = rate * scale / np.sqrt(1 + np.arange(step + 1, step + 1 + len(fy)) / 1000)
            for at in range(0, len(fy), RUN):
                run = slice(at, at + RUN)
                w = _steps(fx[run], fy[run], w, size[run, None], np.array([decay]), loss, eps)
            step += len(fy)
    return w[0]


def cross_errors(x: np.ndarray, y: np.ndarray, loss: str, settings: list[tuple[float, float]], cv: int, eps: float = 0.05, features=None) -> list[float]:
    """Per setting, the mean absolute residual of all points by the weights of one pass over the other folds.

    All settings and folds are lanes of one pass over the data: folds are runs of points, and a
    lane skips its own.
    """
    of = features or (lambda rows: rows)
    n, parts = len(y), folds(len(y), cv)
    if not n:
        return [0.0 for _ in settings]
    lo_of, hi_of = np.array([p[0] for p in parts]), np.array([p[-1] + 1 for p in parts])
    own = np.array([squares(x, of, a, b) for a, b in zip(lo_of.tolist(), hi_of.tolist(), strict=True)])
    mean = np.array([own[np.arange(len(own)) != f].sum() for f in range(len(own))]) / np.maximum(n - (hi_of - lo_of), 1)
    lanes = len(settings) * len(parts)
    rate = np.repeat([r for r, _ in settings], len(parts)) / np.tile(np.maximum(1.0, mean), len(settings))
    decay = np.repeat([d for _, d in settings], len(parts))
    begin, end = np.tile(lo_of, len(settings)), np.tile(hi_of, len(settings))
    w = np.zeros((lanes, of(x[:1]).shape[1] + 1))
    for lo in range(0, n, BLOCK):
        fx, fy = of(x[lo : lo + BLOCK]), y[lo : lo + BLOCK]
        for at in range(0, len(fy), RUN):
            i = np.arange(lo + at, lo + min(at + RUN, len(fy)))[:, None]
            step = i + 1 - np.where(i >= end, end - begin, 0)
            size = np.where((i >= begin) & (i < end), 0.0, rate / np.sqrt(1 + step / 1000))
            w = _steps(fx[at : at + RUN], fy[at : at + RUN], w, size, decay, loss, eps)
    out = np.zeros(len(settings))
    for f, (a, b) in enumerate(zip(lo_of.tolist(), hi_of.tolist(), strict=True)):
        for lo in range(a, b, BLOCK):
            hi = min(b, lo + BLOCK)
            out += np.abs(y[lo:hi, None] - of(x[lo:hi]) @ w[f :: len(parts), :-1].T - w[f :: len(parts), -1]).sum(0)
    return (out / n).tolist()


GRID = [(rate, decay) for rate in (0.3, 1.0, 3.0) for decay in (0.0, 1e-3)]


class LinearSGD:
    """Linear regressor by SGD with cross-validated step and decay (offline)."""

    def __init__(self, loss: str = "insensitive", cv: int = 10, epochs: int = 2, seed: int = 0) -> None:
        self.loss, self.cv, self.epochs, self.seed = loss, cv, epochs, seed

    def fit(self, x: np.ndarray, y: np.ndarray, features=None) -> LinearSGD:
        tried = zip(GRID, cross_errors(x, y, self.loss, GRID, self.cv, features=features), strict=True)
        (rate, decay), error = min(tried, key=lambda t: t[1])
        self.w = sgd(x, y, self.loss, rate, decay, self.epochs, seed=self.seed, features=features)
        self.var = laplace_variance(np.array([error]))
        return self

    def predict(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        return x @ self.w[:-1] + self.w[-1], np.full(len(x), self.var)


class OnlineLinear(LinearSGD):
    """The same in one pass over the stream: the first third picks step and decay.

    After ``fit`` it goes on learning: ``learn`` takes each outcome as it arrives, also while it is
    tested, and the spread of its forecasts follows the errors so far.
    """

    def fit(self, x: np.ndarray, y: np.ndarray) -> OnlineLinear:
        third = max(2, len(y) // 3)
        errors = cross_errors(x[:third], y[:third], self.loss, GRID, self.cv)
        self.setting = GRID[errors.index(min(errors))]
        self.w = sgd(x[:third], y[:third], self.loss, *self.setting, 1)
        self.seen, self.missed = 0, 0.0
        for lo in range(third, len(y), 64):
            self.learn(x[lo : lo + 64], y[lo : lo + 64])
        if not self.seen:
            self.seen, self.missed = len(y), float(np.abs(y).sum())
        return self

    def learn(self, x: np.ndarray, y: np.ndarray) -> None:
        self.missed += float(np.abs(y - x @ self.w[:-1] - self.w[-1]).sum())
        self.seen += len(y)
        self.w = sgd(x, y, self.loss, *self.setting, 1, w=self.w)

    @property
    def var(self) -> float:
        return laplace_variance(np.array([self.missed / max(1, self.seen)]))

    @var.setter
    def var(self, value: float) -> None:
        pass


class LowRankSVR:
    """Insensitive regression on rank-limited kernel features (pivoted partial Cholesky)."""

    def __init__(self, rank: int = 128, seed: int = 0, epochs: int = 8, cv: int = 10, subset: int = 200) -> None:
        self.rank, self.seed, self.epochs, self.cv, self.subset = rank, seed, epochs, cv, subset

    def fit(self, x: np.ndarray, y: np.ndarray) -> LowRankSVR:
        pick = np.random.default_rng(self.seed).permutation(len(x))[: self.subset]
        s = gp.squared_distances(x[pick], x[pick])
        self.length = max(float(np.median(s[s > 0])) if (s > 0).any() else 1.0, 1e-9)
        pivots = self._pivots(x)
        self.basis = x[pivots]
        k = np.exp(-0.5 * gp.squared_distances(self.basis, self.basis) / self.length) + 1e-8 * np.eye(len(pivots))
        self.map = np.linalg.inv(np.linalg.cholesky(k)).T
        self.model = LinearSGD("insensitive", cv=self.cv, epochs=self.epochs, seed=self.seed).fit(x, y, self._features)
        return self

    def _pivots(self, x: np.ndarray, block: int = 256) -> list[int]:
        """Points of the largest residual, one by one, without a matrix of all points.

        A residual only falls as pivots join. So a block's largest one is a bound until it is brought
        up to date, and the block that leads when it is up to date holds the next pivot.
        """
        n = -(-len(x) // block)
        most, first, fresh = np.ones(n), np.zeros(n, np.int64), np.zeros(n, np.int64)
        pivots, half = [], np.zeros((0, 0))
        while len(pivots) < min(self.rank, len(x)):
            b = int(most.argmax())
            if fresh[b] < len(pivots):
                own = x[b * block : (b + 1) * block]
                col = np.exp(-0.5 * gp.squared_distances(own, x[pivots]) / self.length) @ half
                left = np.maximum(1.0 - np.einsum("ij,ij->i", col, col), 0.0)
                first[b], most[b], fresh[b] = left.argmax(), left.max(), len(pivots)
                continue
            if most[b] < 1e-6:
                break
            pivots.append(int(b * block + first[b]))
            k = np.exp(-0.5 * gp.squared_distances(x[pivots], x[pivots]) / self.length) + 1e-12 * np.eye(len(pivots))
            half = np.linalg.inv(np.linalg.cholesky(k)).T
        return pivots

    def _features(self, x: np.ndarray) -> np.ndarray:
        return np.exp(-0.5 * gp.squared_distances(x, self.basis) / self.length) @ self.map

    def predict(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        return self.model.predict(self._features(x))


def smooth(c: np.ndarray, period: int, alpha: float, beta: float, gamma: float):
    """Additive level, trend and season: one-step residuals and the final state."""
    if len(c) < 2 * period:
        return None
    level, season = float(c[:period].mean()), c[:period] - c[:period].mean()
    trend = float((c[period : 2 * period].mean() - c[:period].mean()) / period)
    season, res = season.copy(), np.zeros(len(c) - period)
    for i in range(period, len(c)):
        s = i % period
        guess = level + trend + season[s]
        res[i - period] = c[i] - guess
        new = alpha * (c[i] - season[s]) + (1 - alpha) * (level + trend)
        trend = beta * (new - level) + (1 - beta) * trend
        level = new
        season[s] = gamma * (c[i] - level) + (1 - gamma) * season[s]
    return res, level, trend, season


class SeasonalSmoothing:
    """Level, trend and season; parameters by least squares over a grid; all data or the last cycles."""

    def __init__(self, period: int, cycles: int | None = None) -> None:
        self.period, self.cycles = period, cycles

    def forecast(self, c: np.ndarray, horizons: tuple[int, ...]) -> list[tuple[float, float]]:
        if self.cycles:
            c = c[-self.cycles * self.period :]
        best = None
        for a in (0.1, 0.3, 0.6):
            for b in (0.0, 0.05):
                for g in (0.05, 0.3):
                    got = smooth(c, self.period, a, b, g)
                    if got is not None and (best is None or (got[0] ** 2).sum() < (best[0][0] ** 2).sum()):
                        best = (got, a)
        if best is None:
            return [(float(c[-1]), max(float(c.var()), 1e-6)) for _ in horizons]
        (res, level, trend, season), a = best
        var = float((res**2).mean())
        return [(level + h * trend + float(season[(len(c) - 1 + h) % self.period]), max(var * (1 + (h - 1) * a * a), 1e-6)) for h in horizons]


class LazyKNN:
    """Outcomes of the nearest segments weighted by inverse distance."""

    def __init__(self, k: int = 32, d: int = 64, rho: int = 8, eps: float = 1e-9, root: bool = False) -> None:
        self.k, self.d, self.rho, self.eps, self.root = k, d, rho, eps, root

    def forecast(self, c: np.ndarray, horizons: tuple[int, ...]) -> list[tuple[float, float]]:
        h = max(horizons)
        d = min(self.d, max(1, len(c) - h - 1))
        lb = kernels.chosen(kernels.direct_bounds(c, c[-d:], d, self.rho), "max")
        t, dist, _ = kernels.knn(c, c[-d:], d, self.k, len(c) - d - h, self.rho, lb)
        if not len(t):
            return [(float(c[-1]), max(float(c.var()), 1e-6)) for _ in horizons]
        w = 1 / (np.sqrt(dist) + self.eps if self.root else dist + self.eps)
        w /= w.sum()
        return [(float(w @ c[t + d - 1 + x]), max(float(c[t + d - 1 + x].var()), 1e-6)) for x in horizons]


MODELS = {
    "projected_gp": lambda **o: ProjectedGP(**o),
    "inducing_gp": lambda **o: InducingGP(**o),
    "lowrank_svr": lambda **o: LowRankSVR(**o),
    "sgd_svr": lambda **o: LinearSGD("insensitive", **o),
    "sgd_robust": lambda **o: LinearSGD("huber", **o),
    "online_svr": lambda **o: OnlineLinear("insensitive", **o),
    "online_robust": lambda **o: OnlineLinear("huber", **o),
    "lazy_knn": lambda **o: LazyKNN(**o),
    "seasonal_full": lambda period=24, **o: SeasonalSmoothing(period, **o),
    "seasonal_tail": lambda period=24, cycles=10, **o: SeasonalSmoothing(period, cycles, **o),
}
#: Those that learn on from every outcome that arrives after the first request.
UPDATED = {"online_svr", "online_robust"}
#: Those that read the whole history at every request instead of a trained state.
ONLINE = {"lazy_knn", "seasonal_full", "seasonal_tail"}
