"""Cells: extent, number of layers, cell of a point, parents, neighbours, keys."""

from __future__ import annotations

import math
from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..spec import GridSpec


def extent(points: DataFrame, levels: int, dims: Sequence[str] = ("x", "y"), branch: int = 2, square: bool = True, pad: float = 0.0) -> GridSpec:
    """Root cell of the points: one aggregate, one row to the driver. square: the longest side for all dimensions."""
    r = points.agg(*[f(d).alias(f"{n}_{d}") for d in dims for n, f in (("lo", F.min), ("hi", F.max))]).first()
    if r is None or any(r[f"lo_{d}"] is None for d in dims):
        raise ValueError("no points with coordinates")
    sides = [max(r[f"hi_{d}"] - r[f"lo_{d}"], 1e-9) + 2 * pad for d in dims]
    sides = [max(sides)] * len(dims) if square else sides
    return GridSpec(tuple(float(r[f"lo_{d}"] - pad) for d in dims), tuple(map(float, sides)), levels, branch, tuple(dims))


def choose_levels(n: int, target: float = 100.0, branch: int = 2, dims: int = 2) -> int:
    """The most layers that leave about ``target`` objects in a bottom cell on average."""
    return 1 + max(0, math.floor(math.log(max(1.0, n / target)) / math.log(branch**dims)))


def assign(points: DataFrame, spec: GridSpec, level: int | None = None) -> DataFrame:
    """``points`` with the cell index of each dimension on a level. Rows without a coordinate or outside the box are left
    out; the upper edge belongs to the last cell."""
    across = spec.across(level)
    out = points
    for d, low, side in zip(spec.dims, spec.low, spec.side):
        c = F.col(d)
        out = out.where(c.isNotNull() & (c >= low) & (c <= low + side))
        place = F.floor((c - F.lit(low)) / F.lit(side / across)).cast("long")
        out = out.withColumn(f"i{d}", F.least(F.greatest(place, F.lit(0).cast("long")), F.lit(across - 1).cast("long")))
    return out


def key(spec: GridSpec, level: int | None = None, indexes: Sequence[str] | None = None):
    """Interleaved key of a cell: the parent of a key is the key divided by the fan-out, children of a key are contiguous."""
    names = indexes or spec.indexes
    total = F.lit(0).cast("long")
    for j in range((level or spec.levels) - 1):
        for k, name in enumerate(names):
            digit = F.floor(F.col(name) / spec.branch**j).cast("long") % spec.branch
            total = total + digit * (spec.fan_out**j * spec.branch**k)
    return total


def key_sql(spec: GridSpec, level: int | None = None) -> str:
    """The same key for DuckDB."""
    terms = [f"(({name} // {spec.branch**j}) % {spec.branch}) * {spec.fan_out**j * spec.branch**k}" for j in range((level or spec.levels) - 1) for k, name in enumerate(spec.indexes)]
    return " + ".join(terms) or "0"


def unkey(spec: GridSpec, cell: str = "cell") -> list:
    """Index columns of a key."""
    out = []
    for k, name in enumerate(spec.indexes):
        total = F.lit(0).cast("long")
        for j in range(spec.levels - 1):
            total = total + F.floor(F.col(cell) / (spec.fan_out**j * spec.branch**k)).cast("long") % spec.branch * spec.branch**j
        out.append(total.alias(name))
    return out


def cells_in_reach(reach: float, side: Sequence[float]) -> list[tuple[int, int]]:
    """Offsets of cells whose centres lie within a distance of a cell's centre."""
    rx, ry = (int(reach / s + 1e-9) for s in side)
    return [(i, j) for i in range(-rx, rx + 1) for j in range(-ry, ry + 1) if (i * side[0]) ** 2 + (j * side[1]) ** 2 <= reach * reach * (1 + 1e-9)]
