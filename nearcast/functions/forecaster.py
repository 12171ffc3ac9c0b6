"""One sensor's continuous forecaster: the same object runs in replay and in stream state.

Order within a tick: score what was forecast for it, reweigh, sleep and wake, search, predict.
"""

from __future__ import annotations

from collections import Counter

import numpy as np

from nearcast.functions import gp, kernels, mixing
from nearcast.params import Params


#: What predicts from the k nearest segments: (probe, segments, outcomes, state, parameters) to (mean, variance, state).
CELLS: dict = {
    "mean": lambda x0, x, y, state, p: (float(y.mean()), max(float(y.var()), p.var_floor), state),
    "gp": lambda x0, x, y, state, p: gp.cell(x0, x, y, state, p.steps, p.first_steps, p.var_floor, p.center),
}


class Forecaster:
    """One sensor's forecaster. ``cell`` names an entry of CELLS; others may be added there.

    With ``keep`` only that many latest values at least (and twice that at most) stay in memory.
    """

    def __init__(self, p: Params, cell: str = "mean", variant: str = "adaptive", keep: int | None = None) -> None:
        self.p, self.cell_kind, self.variant, self.keep = p, cell, variant, keep
        self.cells = [(k, d) for k in p.ks for d in p.lengths] if variant != "single" else [(p.ks[-1], p.lengths[len(p.lengths) // 2])]
        self.grids = {h: mixing.Grid(len(self.cells), p.eta_share) for h in p.horizons}
        self.pending: dict[tuple[int, int], tuple[np.ndarray, np.ndarray]] = {}
        self.theta: dict[tuple[int, int], np.ndarray] = {}
        self.carried: dict[int, np.ndarray] = {}
        self.values: list[float] = []
        self.index: kernels.TileIndex | None = None
        self.searched = 0
        #: forecasts that all cells could have made, those that awake ones made, and the lengths of naps taken
        self.offered, self.made, self.naps = 0, 0, Counter()

    def __getstate__(self) -> dict:
        return self.__dict__ | {"index": None}  # the index is rebuilt from the values

    def load(self, values: np.ndarray) -> None:
        """Known history without forecasts."""
        self.values = [float(v) for v in values]
        self.index = None

    def tick(self, value: float, predict: bool = True) -> list[tuple[int, float, float, int]]:
        """Take the next value; (h, mu, var, neighbours) of every horizon."""
        self.values.append(float(value))
        self._forget()
        t0 = len(self.values) - 1
        if self.index is not None:
            self.index.slide(float(value))
        for h, grid in self.grids.items():
            made = self.pending.pop((t0, h), None)
            if made is not None and self.variant == "adaptive":
                mu, var = made
                grid.reweigh(np.where(np.isnan(mu), np.nan, mixing.loglik(value, np.nan_to_num(mu), np.where(np.isnan(var), 1.0, var))))
                before = grid.left.copy()
                grid.turn()
                self.naps.update(grid.left[(before == 0) & (grid.left > 0)].tolist())
        return self.predict() if predict else []

    def _forget(self) -> None:
        """Drop the oldest values once there are twice as many as wanted; positions shift with them."""
        if self.keep is None or len(self.values) <= 2 * max(self.keep, self.p.longest + self.p.h + 1):
            return
        gone = len(self.values) - max(self.keep, self.p.longest + self.p.h + 1)
        self.values = self.values[gone:]
        self.pending = {(t - gone, h): v for (t, h), v in self.pending.items()}
        self.carried = {d: t[t >= gone] - gone for d, t in self.carried.items()}
        self.index = None

    def predict(self) -> list[tuple[int, float, float, int]]:
        p, t0 = self.p, len(self.values) - 1
        c = np.array(self.values)
        usable = [d for d in sorted({d for _, d in self.cells}) if len(c) >= d + p.h + 1]
        if not usable:
            return [(h, float(c[-1]), max(float(c.var()), p.var_floor), 0) for h in p.horizons]
        awake = {h: g.awake for h, g in self.grids.items()}
        found = {}
        longest = min(p.longest, len(c))
        if self.index is None and longest >= p.omega:
            self.index = kernels.TileIndex(c.copy(), p.rho, p.omega)
            self.index.build(c[len(c) - longest :], t0)
        elif self.index is not None and len(self.index.probe) < longest:
            self.index = kernels.TileIndex(c.copy(), p.rho, p.omega)
            self.index.build(c[len(c) - longest :], t0)
        active = [d for d in usable if any(awake[h][i] for h in p.horizons for i, (_, dd) in enumerate(self.cells) if dd == d)]
        tb = self.index.bounds(tuple(active)) if self.index is not None and active else {}
        for d in active:  # lengths whose cells all sleep are not searched
            lb = kernels.chosen(tb[d], p.bound) if d in tb else None
            k = max(k for k, dd in self.cells if dd == d)
            t, dist, info = kernels.knn(c, c[len(c) - longest :], d, k, t0 - d + 1 - p.h, p.rho, lb, "carry", self.carried.get(d))
            self.carried[d] = t
            self.searched += info["survivors"]
            found[d] = t, dist
        out = []
        for h, grid in self.grids.items():
            mu, var = np.full(len(self.cells), np.nan), np.full(len(self.cells), np.nan)
            most = 0
            for i, (k, d) in enumerate(self.cells):
                if d not in found or not awake[h][i] or not len(found[d][0]):
                    continue
                t = found[d][0][:k]
                most = max(most, len(t))
                y = c[t + d - 1 + h]
                x = np.lib.stride_tricks.sliding_window_view(c, d)[t]
                mu[i], var[i], self.theta[(i, h)] = CELLS[self.cell_kind](c[len(c) - d :], x, y, self.theta.get((i, h)), p)
            self.offered += len(self.cells)
            self.made += int((~np.isnan(mu)).sum())
            ok = ~np.isnan(mu)
            if not ok.any():
                out.append((h, float(c[-1]), max(float(c.var()), p.var_floor), 0))
                continue
            w = grid.w if self.variant == "adaptive" else np.ones(len(self.cells))
            w = np.where(ok, w, 0.0)
            if w.sum() <= 0:
                w = ok.astype(float)
            m, v = mixing.combine(w[ok], mu[ok], var[ok])
            self.pending[(t0 + h, h)] = mu, var
            out.append((h, m, max(v, p.var_floor), most))
        return out


def replay(c: np.ndarray, start: int, steps: int, p: Params, cell: str = "mean", variant: str = "adaptive"):
    """(t0, h, mu, var, neighbours) of consecutive requests over a known series."""
    f = Forecaster(p, cell, variant)
    f.load(c[:start])
    for t0 in range(start, min(start + steps, len(c))):
        for h, mu, var, n in f.tick(float(c[t0])):
            yield t0, h, mu, var, n
    return
