"""The self-adjusting grid of forecasters as pure functions, shared by replay and stream."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np


def loglik(y: float, mu: np.ndarray, var: np.ndarray) -> np.ndarray:
    return -0.5 * np.log(2 * np.pi * var) - (y - mu) ** 2 / (2 * var)


def shares(ll: np.ndarray) -> np.ndarray | None:
    """Normalised likelihoods; NaN (not forecast) gets none; None if nothing can be told apart."""
    ok = np.isfinite(ll)
    if not ok.any():
        return None
    p = np.zeros(len(ll))
    p[ok] = np.exp(ll[ok] - ll[ok].max())
    return p / p.sum()


def combine(w: np.ndarray, mu: np.ndarray, var: np.ndarray, how: str = "mixture") -> tuple[float, float]:
    w = w / w.sum()
    m = float(w @ mu)
    if how == "linear":
        return m, float((w * w) @ var)
    return m, float(w @ (var + mu * mu) - m * m)


@dataclass
class Grid:
    """Weights and naps of mn cells for one horizon."""

    n: int
    eta_share: float = 0.5
    w: np.ndarray = field(default=None)  # type: ignore[assignment]
    nap: np.ndarray = field(default=None)  # type: ignore[assignment]
    left: np.ndarray = field(default=None)  # type: ignore[assignment]
    woke: np.ndarray = field(default=None)  # type: ignore[assignment]

    def __post_init__(self) -> None:
        if self.w is None:
            self.w = np.full(self.n, 1 / self.n)
            self.nap, self.left, self.woke = np.ones(self.n, np.int64), np.zeros(self.n, np.int64), np.zeros(self.n, bool)

    @property
    def eta(self) -> float:
        return self.eta_share / self.n

    @property
    def awake(self) -> np.ndarray:
        return self.left == 0

    def reweigh(self, ll: np.ndarray) -> None:
        """Add each awake cell's share of the likelihood, then normalise."""
        p = shares(np.where(self.awake, ll, np.nan))
        if p is not None:
            self.w = np.where(self.awake, self.w + p, 0.0)
            self.w /= self.w.sum()

    def turn(self) -> None:
        """Nights pass, cells below eta fall asleep, cells whose nap is over recover.

        A nap skips exactly ``nap`` forecasts. A cell that relapses right after waking naps twice as
        long; every step awake halves the nap, down to 1.
        """
        awake = self.awake
        drowsy = awake & (self.w < self.eta)
        if drowsy.any() and (awake & ~drowsy).any():
            relapse = drowsy & self.woke
            self.nap[relapse] *= 2
            stay = awake & ~drowsy
            self.nap[stay & ~self.woke] = np.maximum(1, self.nap[stay & ~self.woke] // 2)
            self.w = np.where(stay, self.w, 0.0)
            self.w /= self.w.sum()
            fresh = drowsy
        else:
            self.nap[awake & ~self.woke] = np.maximum(1, self.nap[awake & ~self.woke] // 2)
            fresh = np.zeros(self.n, bool)
        sleeping = ~awake
        self.left[sleeping] -= 1
        back = sleeping & (self.left == 0)
        self.left[fresh] = self.nap[fresh]
        self.woke = back
        if back.any():
            self.w[back] = recovery(self.eta, int(back.sum()))
            self.w /= self.w.sum()


def recovery(eta: float, kappa: int) -> float:
    """Weight of each of kappa recovering cells so that it is eta once all are normalised."""
    return eta / (1 - kappa * eta)
