"""Grid, time and query parameters. Lengths are milli-units, times integer ticks."""

from __future__ import annotations

from dataclasses import dataclass
from fractions import Fraction

SIDE = 1_000_000  # the data space: 1,000 units each way


@dataclass(frozen=True)
class GridSpec:
    """Square cells of side ``l`` over a square space; cells and windows are half-open."""

    l: int = 25_000  # noqa: E741
    side: int = SIDE

    def __post_init__(self) -> None:
        if not 0 < self.l <= self.side:
            raise ValueError("a cell's side must be positive and fit the space")

    @property
    def cells(self) -> int:
        """Cells along one axis; the last may stick out of the space."""
        return -(-self.side // self.l)


@dataclass(frozen=True)
class TimeSpec:
    """Longest gap between a mover's reports, look-ahead of queries, and the horizon that follows."""

    update: int = 60
    ahead: int = 30

    @property
    def horizon(self) -> int:
        return self.update + self.ahead

    def check(self, issued: int, at: int) -> None:
        """A query looks at its issue time or less than ``ahead`` ticks later, so the last tick counted is horizon - 1."""
        if not issued <= at < issued + self.ahead:
            raise ValueError(f"tick {at} is outside [{issued}, {issued + self.ahead})")


@dataclass(frozen=True)
class DenseQuery:
    """Squares of side ``grid.l`` with at least ``rho * area`` movers (more than that if ``strict``) at tick ``at``."""

    rho: Fraction
    at: int = 15
    grid: GridSpec = GridSpec()
    strict: bool = False
    error_factor: float = 0.0

    def __post_init__(self) -> None:
        if not 0 <= self.error_factor <= 1:
            raise ValueError("the error factor lies between 0 and 1")
        if self.rho <= 0:
            raise ValueError("the threshold must be positive")

    @property
    def n_min(self) -> int:
        """Least whole number of movers that passes; rho is per square unit."""
        need = Fraction(self.rho) * Fraction(self.grid.l, 1000) ** 2
        return int(need // 1) + 1 if self.strict else -(-need.numerator // need.denominator)

    @classmethod
    def of_count(cls, n_min: int, at: int = 15, grid: GridSpec | None = None, **more) -> DenseQuery:
        """A query whose squares hold at least ``n_min`` movers."""
        grid = grid or GridSpec()
        return cls(Fraction(n_min) / Fraction(grid.l, 1000) ** 2, at, grid, **more)


# The experiments' parameter table. Thresholds are multiples of the mean count of non-empty cells.
PARAMS = {
    "page_bytes": 4096, "buffer_pages": 50, "node_entries": 200, "update": (60, 120, 240), "ahead": 30, "side": (20_000, 25_000, 50_000),
    "rho": (0.8, 0.9, 1.0, 1.1, 1.2), "multiples": (1.6, 1.8, 2.0, 2.2, 2.4), "queries": 100, "destinations": (50, 100, 200, 300), "movers": (100_000, 1_000_000),
}
