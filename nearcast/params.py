"""Parameters of search, prediction and mixing."""

from __future__ import annotations

from dataclasses import dataclass, replace


@dataclass(frozen=True)
class Params:
    """Band half-width, tile width, probe lengths, neighbour counts, horizons and their options.

    ``threshold``: ``bound`` and ``carry`` are exact (the largest distance of k real candidates);
    ``kth_bound_literal`` and ``carry_literal`` take the one k-th candidate, may lose neighbours
    and exist to measure how many.
    """

    rho: int = 8
    omega: int = 16
    lengths: tuple[int, ...] = (32, 64, 96)
    ks: tuple[int, ...] = (8, 16, 32)
    horizons: tuple[int, ...] = (1,)
    bound: str = "max"
    threshold: str = "bound"
    exclude_overlap: bool = False
    var_floor: float = 1e-6
    center: str = "none"
    steps: int = 5
    first_steps: int = 30
    eta_share: float = 0.5
    tiles_per_chunk: int = 4096

    def __post_init__(self) -> None:
        if not self.lengths or not self.ks or not self.horizons or min(*self.lengths, *self.ks, *self.horizons, self.omega) < 1:
            raise ValueError("lengths, ks, horizons and omega must be positive")
        if self.rho < 0 or self.bound not in ("q", "c", "max"):
            raise ValueError("rho must not be negative and bound is one of q, c, max")
        if self.threshold not in ("bound", "carry", "kth_bound_literal", "carry_literal"):
            raise ValueError(f"unknown threshold {self.threshold}")
        object.__setattr__(self, "lengths", tuple(sorted(set(self.lengths))))
        object.__setattr__(self, "ks", tuple(sorted(set(self.ks))))
        object.__setattr__(self, "horizons", tuple(sorted(set(self.horizons))))

    @property
    def longest(self) -> int:
        return self.lengths[-1]

    @property
    def k(self) -> int:
        return self.ks[-1]

    @property
    def h(self) -> int:
        return self.horizons[-1]

    def but(self, **changes) -> Params:
        changes.setdefault("lengths", self.lengths)
        return replace(self, **changes)


PAPER = Params()
SMALL = Params(rho=2, omega=4, lengths=(8, 16, 24), ks=(2, 4, 8))
SINGLE = Params(lengths=(64,), ks=(32,))
EXAMPLE = Params(rho=1, omega=3, lengths=(6, 9), ks=(1, 2))
