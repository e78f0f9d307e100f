"""When a region must be returned, from its width."""

from __future__ import annotations

import math


def must_return(width: float, side: float, area: float) -> bool:
    """Whether the whole cells inside a square of this width are surely enough: the crossed ones are taken off."""
    return width * width - 4 * (math.ceil(width / side) + 1) * side * side >= area


def must_return_text(width: str, area: str) -> str:
    """``must_return`` of two columns with unit cells, as text for Spark and DuckDB."""
    return f"{width} * {width} - 4 * (ceil({width}) + 1) >= {area}"


def max_cell_side(width: float, area: float, digits: int = 40) -> float:
    """The largest side of a cell, found by halving, with which a region of this width must be returned; 0 if none."""
    if width * width <= area:
        return 0.0
    lo, hi = 0.0, width
    for _ in range(digits):
        mid = (lo + hi) / 2
        lo, hi = (mid, hi) if must_return(width, mid, area) else (lo, mid)
    return lo


def smallest_width(area_in_cells: int) -> int:
    """The smallest whole width, in cells, that guarantees an area."""
    w = 1
    while not must_return(w, 1.0, area_in_cells):
        w += 1
    return w
