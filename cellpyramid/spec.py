"""Specifications: grids, intervals, places, region queries, build options."""

from __future__ import annotations

import math
from dataclasses import dataclass, field

INF = math.inf
FITS = ("NORMAL", "UNIFORM", "EXPONENTIAL", "NONE")  #: order decides ties


@dataclass(frozen=True)
class Interval:
    """Values from lo to hi; either end may be infinite or open."""

    lo: float = -INF
    hi: float = INF
    lo_open: bool = False
    hi_open: bool = False

    def holds(self, expr: str) -> str:
        """SQL text of membership."""
        parts = []
        if self.lo > -INF:
            parts.append(f"{expr} {'>' if self.lo_open else '>='} {number(self.lo)}")
        if self.hi < INF:
            parts.append(f"{expr} {'<' if self.hi_open else '<='} {number(self.hi)}")
        return " and ".join(parts) or "true"


@dataclass(frozen=True)
class GridSpec:
    """A box cut into cells; level 1 is the whole box, the children of a cell are ``branch`` to the power of the dimensions."""

    low: tuple[float, ...]
    side: tuple[float, ...]
    levels: int
    branch: int = 2
    dims: tuple[str, ...] = ("x", "y")

    def __post_init__(self):
        if not len(self.low) == len(self.side) == len(self.dims) or self.levels < 1 or self.branch < 2 or min(self.side) <= 0:
            raise ValueError("a grid needs a low corner, a positive side and a name for each dimension, a level and two branches")
        if self.branch ** ((self.levels - 1) * len(self.dims)) > 2**62:
            raise ValueError("cell keys would not fit 63 bits")

    @property
    def fan_out(self) -> int:
        return self.branch ** len(self.dims)

    def across(self, level: int | None = None) -> int:
        """Cells along one dimension of a level (the bottom one by default)."""
        return self.branch ** ((level or self.levels) - 1)

    @property
    def cell_side(self) -> tuple[float, ...]:
        return tuple(s / self.across() for s in self.side)

    @property
    def reach_side(self) -> float:
        """The l of the growth distance: the longest side of a bottom cell."""
        return max(self.cell_side)

    @property
    def area(self) -> float:
        """Area of a bottom cell."""
        return math.prod(self.cell_side)

    def total_cells(self) -> int:
        return sum(self.fan_out**i for i in range(self.levels))

    def index(self, dim: str) -> str:
        return f"i{dim}"

    @property
    def indexes(self) -> tuple[str, ...]:
        return tuple(f"i{d}" for d in self.dims)


@dataclass(frozen=True)
class Place:
    """A named box, closed below and open above."""

    name: str
    low: tuple[float, ...]
    high: tuple[float, ...]


@dataclass(frozen=True)
class AttrCondition:
    """At least (and at most) a share of the objects have the attribute within an interval."""

    attr: str
    within: Interval
    percent: Interval = Interval(0.0, 1.0)


@dataclass(frozen=True)
class RegionQuery:
    density: Interval | None = None
    conditions: tuple[AttrCondition, ...] = ()
    area: Interval | None = None
    location: Place | None = None
    confidence: float = 0.95
    returns: tuple[str, ...] = ("REGION",)

    @property
    def alpha(self) -> float:
        return 1.0 - self.confidence

    def threshold(self, condition: AttrCondition | None, cell_area: float) -> float:
        """Objects that a bottom cell must be able to hold: area x density x share, the same on every level."""
        c = self.density.lo if self.density else 0.0
        return cell_area * c * (condition.percent.lo if condition else 1.0)

    def validate(self, spec: GridSpec) -> None:
        """Reject queries under which every cell, even an empty one, would be live, and malformed ones."""
        if not 0 < self.confidence < 1:
            raise ValueError("confidence must lie between 0 and 1")
        if any(not 0 <= k.percent.lo <= k.percent.hi <= 1 for k in self.conditions):
            raise ValueError("shares must lie between 0 and 1")
        lowest = min([self.threshold(k, spec.area) for k in self.conditions] or [self.threshold(None, spec.area)])
        if lowest <= 0 and self.location is None:
            raise ValueError("with no least density or share every empty cell would be live; give a location")


@dataclass(frozen=True)
class BuildOptions:
    attrs: tuple[str, ...] = ()
    fit: dict[str, str] = field(default_factory=dict)  #: attribute -> law, "test" or NONE
    conflict_limit: float = 0.05
    mean_tol: float = 0.5  #: of the parent's deviation: what "about the same mean" means
    sd_tol: float = 0.25  #: of the parent's deviation
    bins: int = 8
    level: float = 0.05
    min_n: int = 40


def number(x: float) -> str:
    """A double literal for Spark SQL and DuckDB alike."""
    if x in (INF, -INF):
        return f"cast('{'' if x > 0 else '-'}Infinity' as double)"
    return f"{float(x)!r}e0" if "e" not in repr(float(x)) else repr(float(x))
