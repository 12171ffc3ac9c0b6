"""Predicted point operations of each strategy, and the choice between them."""

from __future__ import annotations

from nearcast.params import Params


def point_ops(n: int, p: Params, survive: float = 0.1) -> dict[str, float]:
    """Per sensor and step, for a history of n points: bounds, verification and scans."""
    slots, total = p.longest - p.omega + 1, sum(p.lengths)
    sums = 2 * slots * n / p.omega
    verify = survive * total * (2 * p.rho + 1) * n
    return {
        "direct bounds": 2 * total * n,
        "build": 2 * slots * n + sums,
        "slide": (p.rho + 2) * n + sums,
        "scan": total * (2 * p.rho + 1) * n,
        "scan_full": sum(d * d for d in p.lengths) * n,
        "index, first step": 2 * slots * n + sums + verify,
        "index, later step": (p.rho + 2) * n + sums + verify,
        "direct": 2 * total * n + verify,
    }


def choose(n: int, steps: int, p: Params) -> str:
    """The cheapest exact strategy for ``steps`` consecutive requests."""
    ops = point_ops(n, p)
    cost = {"index": ops["index, first step"] + (steps - 1) * ops["index, later step"], "direct": steps * ops["direct"], "scan": steps * ops["scan"]}
    return min(cost, key=cost.get)


def explain_search(n: int, p: Params, steps: int = 1) -> str:
    lines = [f"{name:>18}: {ops:,.0f} point operations" for name, ops in point_ops(n, p).items()]
    return "\n".join([*lines, f"{'choice':>18}: {choose(n, steps, p)}"])
