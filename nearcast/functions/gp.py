"""A small Gaussian process over k neighbours: fit by leave-one-out likelihood, then condition.

Covariance: squared exponential of the Euclidean distance, plus noise on equal indices. Parameters
are log amplitude, log length and log noise. Leave-one-out terms of all points come from one
inverse P: residual alpha_i / P_ii and variance 1 / P_ii with alpha = P y.
"""

from __future__ import annotations

import numpy as np

LOW, HIGH = np.array([-7.0, -5.0, -9.0]), np.array([7.0, 9.0, 5.0])
JITTER = 1e-10


def squared_distances(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return np.maximum((a * a).sum(1)[:, None] + (b * b).sum(1)[None] - 2 * a @ b.T, 0.0)


def covariance(s: np.ndarray, theta: np.ndarray, same: bool = True) -> np.ndarray:
    """From squared distances ``s``; ``same`` adds the noise of equal indices."""
    amp, length, noise = np.exp(2 * theta)
    k = amp * np.exp(-0.5 * s / length)
    return k + noise * np.eye(len(s)) if same else k


def inverse(k: np.ndarray) -> np.ndarray | None:
    for scale in (1.0, 1e4, 1e8):
        try:
            low = np.linalg.cholesky(k + JITTER * scale * np.trace(k) / len(k) * np.eye(len(k)))
        except np.linalg.LinAlgError:
            continue
        half = np.linalg.solve(low, np.eye(len(k)))
        return half.T @ half
    return None


def loo(theta: np.ndarray, s: np.ndarray, y: np.ndarray) -> float:
    """Sum of the log densities of each point given the others; -inf where it can't be computed."""
    p = inverse(covariance(s, theta))
    if p is None:
        return -np.inf
    d = np.maximum(np.diag(p), 1e-300)
    r = (p @ y) / d
    return float((0.5 * np.log(d) - 0.5 * r * r * d - 0.5 * np.log(2 * np.pi)).sum())


def loo_grad(theta: np.ndarray, s: np.ndarray, y: np.ndarray) -> tuple[float, np.ndarray]:
    """(objective, gradient with respect to the log parameters)."""
    amp, length, noise = np.exp(2 * theta)
    k0 = amp * np.exp(-0.5 * s / length)
    p = inverse(k0 + noise * np.eye(len(s)))
    if p is None:
        return -np.inf, np.zeros(3)
    d = np.maximum(np.diag(p), 1e-300)
    alpha = p @ y
    r = alpha / d
    value = float((0.5 * np.log(d) - 0.5 * r * r * d - 0.5 * np.log(2 * np.pi)).sum())
    grad = np.zeros(3)
    for j, dk in enumerate((2 * k0, k0 * s / length, 2 * noise * np.eye(len(s)))):
        z = p @ dk
        grad[j] = ((alpha * (z @ alpha) - 0.5 * (1 + alpha * alpha / d) * (z * p.T).sum(1)) / d).sum()
    return value, grad


def ascend(theta: np.ndarray, s: np.ndarray, y: np.ndarray, steps: int) -> tuple[np.ndarray, float]:
    """One gradient step, then conjugate gradient with backtracking; never worse than the start."""
    value, g = loo_grad(theta, s, y)
    if not np.isfinite(value):
        return theta, value
    direction, before, size = g, g, 0.5 / max(1.0, float(np.abs(g).max()))
    for _ in range(steps):
        if g @ direction <= 0:
            direction = g
        slope = float(g @ direction)
        if slope < 1e-10:
            break
        step, new_value = size, -np.inf
        for _ in range(12):
            trial = np.clip(theta + step * direction, LOW, HIGH)
            new_value = loo(trial, s, y)
            if new_value >= value + 1e-4 * step * slope:
                break
            step *= 0.4
        else:
            break
        if new_value < value:
            break
        theta, size = trial, step * 2
        value, g = loo_grad(theta, s, y)
        direction = g + max(0.0, float(g @ (g - before) / max(before @ before, 1e-300))) * direction
        before = g
    return theta, value


def seeds(s: np.ndarray, y: np.ndarray) -> list[np.ndarray]:
    """Starts from the median distance, and half and twice it."""
    off = s[~np.eye(len(s), dtype=bool)]
    mid = np.sqrt(np.median(off)) if len(off) and np.median(off) > 0 else 1.0
    sd = max(float(np.sqrt((y * y).mean())), 1e-3)
    return [np.clip(np.log(np.array([sd, mid * f, 0.3 * sd])), LOW, HIGH) for f in (1.0, 0.5, 2.0)]


def fit_first(s: np.ndarray, y: np.ndarray, steps: int = 30) -> np.ndarray:
    found = [ascend(t, s, y, steps) for t in seeds(s, y)]
    return max(found, key=lambda f: f[1])[0]


def fit_next(theta: np.ndarray, s: np.ndarray, y: np.ndarray, steps: int = 5) -> np.ndarray:
    return ascend(theta, s, y, steps)[0]


def condition(theta: np.ndarray, s: np.ndarray, s0: np.ndarray, y: np.ndarray, floor: float = 1e-6) -> tuple[float, float]:
    """Mean and variance at a point with squared distances ``s0`` to the neighbours, noise included."""
    amp, _, noise = np.exp(2 * theta)
    p = inverse(covariance(s, theta))
    if p is None:
        return float(y.mean()), max(float(y.var()), floor)
    k0 = covariance(s0[None], theta, False)[0]
    return float(k0 @ p @ y), max(float(amp + noise - k0 @ p @ k0), floor)


def cell(x0: np.ndarray, x: np.ndarray, y: np.ndarray, theta: np.ndarray | None, steps: int, first_steps: int, floor: float, center: str = "none") -> tuple[float, float, np.ndarray]:
    """Fit (warm if ``theta`` is given) and forecast: (mu, var, theta)."""
    shift = float(y.mean()) if center == "neighbours" else 0.0
    s, s0, z = squared_distances(x, x), squared_distances(x0[None], x)[0], y - shift
    if len(y) < 2:
        return shift + float(z.mean()), max(1.0, floor), theta if theta is not None else np.zeros(3)
    theta = fit_first(s, z, first_steps) if theta is None else fit_next(theta, s, z, steps)
    mu, var = condition(theta, s, s0, z, floor)
    return mu + shift, var, theta
