"""Regions of live cells: contiguity, growth by density, area, functions, outlines, width."""

from __future__ import annotations

import math
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..spec import GridSpec, Interval, RegionQuery, number
from . import grid
from .components import connected, durable

#: Up to so many live cells are joined into regions on the driver.
FEW = 200_000


def reach(c: float, side: float, f: float = 1.0) -> float:
    """Distance within which cells are examined: at least a cell, more only where cells are small for the density."""
    return max(side, math.sqrt(f / (c * math.pi))) if c > 0 else side


def _links(a: DataFrame, b: DataFrame, spec: GridSpec, offsets: list[tuple[int, int]]) -> DataFrame:
    """Pairs of cells of ``a`` and ``b`` (columns ix, iy, node) at the given offsets, by equi-joins on shifted indexes."""
    x, y = spec.indexes
    steps = F.explode(F.array(*[F.struct(F.lit(i).alias("i"), F.lit(j).alias("j")) for i, j in offsets])).alias("o")
    asked = a.select(F.col("node").alias("a"), x, y, steps).select("a", (F.col(x) + F.col("o.i")).alias(x), (F.col(y) + F.col("o.j")).alias(y))
    return asked.join(b.select(F.col("node").alias("b"), x, y), [x, y]).select("a", "b")


_HALF = {"edge": [(1, 0), (0, 1)], "corner": [(1, 0), (0, 1), (1, 1), (1, -1)]}


def contiguous(live: DataFrame, spec: GridSpec, contiguity: str = "edge", engine: str = "auto") -> DataFrame:
    """``live`` with region_id, the smallest key of the region's cells. edge: four neighbours, corner: eight.

    engine="auto": up to ``FEW`` live cells, known from the grid or counted, are collected once and joined on the driver;
    more by links and contraction rounds. "driver" and "distributed" force either.
    """
    half = _HALF[contiguity]
    if engine not in ("auto", "driver", "distributed"):
        raise ValueError(f"no engine named {engine}")
    if engine == "driver" or engine == "auto" and spec.fan_out ** (spec.levels - 1) <= FEW:
        return _joined(live, spec, half)
    nodes = durable(live.withColumn("node", grid.key(spec)))  # asked several times; the descent runs once
    if engine == "auto" and nodes.count() <= FEW:
        return _joined(nodes.drop("node"), spec, half)
    at = nodes.select("node", *spec.indexes)
    found = connected(at.select("node"), _links(at, at, spec, half), "distributed")
    return nodes.join(found, "node").withColumnRenamed("component", "region_id").withColumnRenamed("node", "cell")


def _joined(live: DataFrame, spec: GridSpec, half: list[tuple[int, int]]) -> DataFrame:
    """The same from one collected table of few cells: one job, and what follows reads local rows."""
    table = live.toArrow()
    x, y = (table.column(i).to_pylist() for i in spec.indexes)
    keys = sum((np.array(v, np.int64) // spec.branch**j % spec.branch * (spec.fan_out**j * spec.branch**k) for j in range(spec.levels - 1) for k, v in enumerate((x, y))), np.zeros(len(x), np.int64)).tolist()
    at = dict(zip(zip(x, y), range(len(keys))))
    parent = list(range(len(keys)))

    def find(i: int) -> int:
        while parent[i] != i:
            parent[i] = parent[parent[i]]
            i = parent[i]
        return i

    for (i, j), own in at.items():
        for di, dj in half:
            if (other := at.get((i + di, j + dj))) is not None:
                a, b = find(own), find(other)
                if keys[a] < keys[b]:
                    parent[b] = a
                else:
                    parent[a] = b
    named = table.append_column("cell", pa.array(keys, pa.int64())).append_column("region_id", pa.array([keys[find(i)] for i in range(len(keys))], pa.int64()))
    return live.sparkSession.createDataFrame(named)


def _rows_in_reach(offsets: list[tuple[int, int]]) -> dict[int, int]:
    """Half width of a disc of cells in each of its rows."""
    return {j: max(i for i, k in offsets if k == j) for j in {k for _, k in offsets}}


def _over_rows(centres: DataFrame, cells: DataFrame, spec: GridSpec, rows: dict[int, int], value: str, how) -> DataFrame:
    """``(node, value)``: an aggregate of ``cells(ix, iy, value)`` over the disc around each of ``centres(node, ix, iy)``.

    Each centre stands in every row that its disc meets, beside that row's cells, and a window of the disc's width there
    gathers them: a disc of radius r costs 2r + 1 rows and not their square.
    """
    x, y = spec.indexes
    out = None
    for width in sorted(set(rows.values())):
        steps = F.explode(F.array(*[F.lit(j).cast("long") for j in sorted(rows) if rows[j] == width])).alias("__j")
        asked = centres.select("node", x, F.col(y), steps).select("node", x, (F.col(y) + F.col("__j")).alias(y), F.lit(None).cast(cells.schema[value].dataType).alias(value))
        both = asked.unionByName(cells.select(F.lit(None).cast("long").alias("node"), x, y, value))
        window = Window.partitionBy(y).orderBy(x).rangeBetween(-width, width)
        own = both.withColumn("__v", how(value).over(window)).where("node is not null and __v is not null").select("node", "__v")
        out = own if out is None else out.unionByName(own)
    return out.groupBy("node").agg(how("__v").alias(value))


def _reach_links(core: DataFrame, spec: GridSpec, rows: dict[int, int]) -> DataFrame:
    """Links ``(a, b)`` that connect the cells of ``core(node, ix, iy)`` just as all pairs within reach do.

    In every row of a cell's disc it is linked to the nearest core on either side: the others on that side lie within the
    row's own reach of each other, and neighbours in a row are linked by the middle row.
    """
    x, y = spec.indexes
    out = None
    for j in sorted(k for k in rows if k >= 0):
        asked = core.select(F.col("node").alias("a"), F.lit(None).cast("long").alias("b"), x, (F.col(y) + j).alias(y), F.lit(None).cast("long").alias("at"))
        both = asked.unionByName(core.select(F.lit(None).cast("long").alias("a"), F.col("node").alias("b"), x, y, F.col(x).alias("at")))
        struct = F.when(F.col("b").isNotNull(), F.struct("at", "b"))
        left = Window.partitionBy(y).orderBy(x).rangeBetween(-rows[j], -1 if j == 0 else 0)
        right = Window.partitionBy(y).orderBy(x).rangeBetween(1 if j == 0 else 0, rows[j])
        near = both.withColumns({"l": F.max(struct).over(left), "r": F.min(struct).over(right)}).where("a is not null")
        own = near.select("a", F.explode(F.array("l.b", "r.b")).alias("b")).where("b is not null and a <> b")
        out = own if out is None else out.unionByName(own)
    return out.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()


def grow(live: DataFrame, bottom: DataFrame, spec: GridSpec, c: float, d: float, disc_area: str = "cells", engine: str = "auto") -> DataFrame:
    """``live`` cells that belong to a region, with region_id and is_core.

    A live cell is core if the density within ``d`` of its centre (over all cells there) reaches ``c``; cores within reach
    are one region, and another live cell joins the region with the smallest id of the cores that reach it. disc_area:
    the sum of the cells' areas, or "circle" for the disc's own. A disc costs its rows of cells, not its cells.
    """
    offsets = grid.cells_in_reach(d, spec.cell_side)
    area = math.pi * d * d if disc_area == "circle" else len(offsets) * spec.area
    x, y = spec.indexes
    rows = _rows_in_reach(offsets)
    live = durable(live)
    nodes = live.select(grid.key(spec).alias("node"), x, y)
    around = _over_rows(nodes, bottom.select(x, y, F.col("n").cast("long").alias("around")), spec, rows, "around", F.sum)
    judged = durable(nodes.join(around, "node").withColumn("is_core", F.col("around") >= c * area - 1e-9))
    core = judged.where("is_core").select("node", x, y)
    roots = durable(connected(core.select("node"), durable(_reach_links(core, spec, rows)), engine).withColumnRenamed("component", "region_id"))
    edge = judged.where("not is_core").select("node", x, y)
    joined = _over_rows(edge, core.join(roots, "node").select(x, y, "region_id"), spec, rows, "region_id", F.min)
    members = roots.select("node", "region_id", F.lit(True).alias("is_core")).unionByName(joined.select("node", "region_id", F.lit(False).alias("is_core")))
    return live.withColumn("node", grid.key(spec)).join(members, "node").withColumnRenamed("node", "cell")


def summarise(region_cells: DataFrame, spec: GridSpec, area: Interval | None = None) -> DataFrame:
    """``(region_id, n_cells, area, n, density, bounds)`` of regions of enough whole cells."""
    x, y = spec.indexes
    w, h = spec.cell_side
    found = region_cells.groupBy("region_id").agg(
        F.count("*").alias("n_cells"), F.sum("n").alias("n"), F.min(x).alias("__x"), F.max(x).alias("__x2"), F.min(y).alias("__y"), F.max(y).alias("__y2")
    )
    if area:
        need = math.ceil(area.lo / spec.area - 1e-9)
        if area.lo_open and math.isclose(need * spec.area, area.lo):
            need += 1
        found = found.where(F.col("n_cells") >= need)
        if area.hi < math.inf:
            found = found.where(F.expr(Interval(hi=area.hi, hi_open=area.hi_open).holds(f"n_cells * {number(spec.area)}")))
    size = F.col("n_cells") * F.lit(spec.area)
    return found.select(
        "region_id", "n_cells", size.alias("area"), "n", (F.col("n") / size).alias("density"), (spec.low[0] + F.col("__x") * w).alias("x_lo"), (spec.low[1] + F.col("__y") * h).alias("y_lo"),
        (spec.low[0] + (F.col("__x2") + 1) * w).alias("x_hi"), (spec.low[1] + (F.col("__y2") + 1) * h).alias("y_hi"),
    )


def in_regions(region_cells: DataFrame, regions: DataFrame) -> DataFrame:
    """Cells of the regions that are left."""
    return region_cells.join(regions.select("region_id"), "region_id", "left_semi")


def function(region_cells: DataFrame, name: str, attr: str | float | None = None) -> DataFrame:
    """A function of each region from its cells' statistics: RANGE, COUNT, MEAN, STD or SUM of an attribute, or DENSITY, with
    ``attr`` the area of a cell."""
    name = name.upper()
    if name == "COUNT":
        return region_cells.groupBy("region_id").agg(F.sum("n").alias("count"))
    if name == "DENSITY":
        return region_cells.groupBy("region_id").agg((F.sum("n") / (F.count("*") * F.lit(float(attr)))).alias("density"))
    a = f"a_{attr}"
    n, m, s = F.col(f"{a}.n"), F.coalesce(F.col(f"{a}.m"), F.lit(0.0)), F.coalesce(F.col(f"{a}.s"), F.lit(0.0))
    if name == "RANGE":
        return region_cells.groupBy("region_id").agg(F.min(f"{a}.min").alias(f"{attr}_lo"), F.max(f"{a}.max").alias(f"{attr}_hi"))
    if name == "SUM":
        return region_cells.groupBy("region_id").agg(F.sum(n * m).alias(f"{attr}_sum"))
    if name == "MEAN":
        return region_cells.groupBy("region_id").agg((F.sum(n * m) / F.sum(n)).alias(f"{attr}_mean"))
    if name == "STD":
        mean = region_cells.groupBy("region_id").agg((F.sum(n * m) / F.sum(n)).alias("__mean"))
        centred = region_cells.join(mean, "region_id").groupBy("region_id")
        return centred.agg(F.sqrt(F.sum(n * (s * s + (m - F.col("__mean")) * (m - F.col("__mean")))) / F.sum(n)).alias(f"{attr}_std"))
    raise ValueError(f"no region function named {name}")


def point_function(points: DataFrame, region_cells: DataFrame, spec: GridSpec, q: RegionQuery, name: str, attr: str, share: float = 0.5) -> DataFrame:
    """A function of the objects inside each region, from the points: QUANTILE of an attribute at ``share`` by a mergeable
    sketch, or RANGE of it over the objects only that meet every condition of the query (and not all of the cells')."""
    inside = grid.assign(points, spec).join(region_cells.select("region_id", *spec.indexes), list(spec.indexes))
    v = F.col(attr).cast("double")
    if name.upper() == "QUANTILE":
        sketch = F.kll_sketch_agg_double(v)
        return inside.where(v.isNotNull() & ~F.isnan(v)).groupBy("region_id").agg(sketch.alias("__s")).select("region_id", F.kll_sketch_get_quantile_double("__s", F.lit(float(share))).alias(f"{attr}_q"))
    if name.upper() == "RANGE":
        for c in q.conditions:
            inside = inside.where(F.expr(c.within.holds(f"cast({c.attr} as double)")))
        return inside.groupBy("region_id").agg(F.min(v).alias(f"{attr}_lo"), F.max(v).alias(f"{attr}_hi"))
    raise ValueError(f"no function of points named {name}")


def boundary(region_cells: DataFrame, spec: GridSpec) -> DataFrame:
    """``(region_id, ix, iy, side)``: sides of cells without a neighbour of the same region."""
    x, y = spec.indexes
    sides = F.explode(F.array(*[F.struct(F.lit(k).alias("side"), F.lit(i).alias("i"), F.lit(j).alias("j")) for k, i, j in (("left", -1, 0), ("right", 1, 0), ("down", 0, -1), ("up", 0, 1))])).alias("o")
    own = region_cells.select("region_id", x, y)
    asked = own.select("region_id", F.col(x).alias("cx"), F.col(y).alias("cy"), sides).select("region_id", "cx", "cy", "o.side", (F.col("cx") + F.col("o.i")).alias(x), (F.col("cy") + F.col("o.j")).alias(y))
    return asked.join(own, ["region_id", x, y], "left_anti").select("region_id", F.col("cx").alias(x), F.col("cy").alias(y), "side")


def width(region_cells: DataFrame, spec: GridSpec) -> DataFrame:
    """``(region_id, width)``: side of the largest square of whole cells inside each region.

    Squares double in size while any is left, then the largest is narrowed down between the two sizes; a square of side
    a + b stands where four squares of side a (a <= 2b overlap allowed) stand at its corners. Every step is an equi-join.
    """
    x, y = spec.indexes
    squares = {1: region_cells.select("region_id", x, y).distinct()}

    def joined(a: int, step: int) -> DataFrame:
        base = squares[a]
        out = base
        for i, j in ((step, 0), (0, step), (step, step)):
            out = out.join(base.select("region_id", (F.col(x) - i).alias(x), (F.col(y) - j).alias(y)), ["region_id", x, y], "left_semi")
        return durable(out)

    size = 1
    while size * 2 <= spec.across():
        squares[size * 2] = joined(size, size)
        if squares[size * 2].isEmpty():
            break
        size *= 2
    for s in range(size + 1, min(2 * size, spec.across()) + 1):
        squares[s] = joined(size, s - size)
        if squares[s].isEmpty():
            break
    sizes = [(s, df) for s, df in sorted(squares.items())]
    all_sizes = reduce(DataFrame.unionByName, [df.select("region_id", F.lit(s).alias("w")).distinct() for s, df in sizes])
    return all_sizes.groupBy("region_id").agg((F.max("w") * F.lit(min(spec.cell_side))).alias("width"))


def from_live(live: DataFrame, bottom: DataFrame, spec: GridSpec, q: RegionQuery, contiguity: str = "edge", f: float = 1.0, engine: str = "auto") -> tuple[DataFrame, DataFrame]:
    """Region cells and regions of a query: neighbours if the growth distance only reaches them, else growth by density."""
    c = q.density.lo if q.density else 0.0
    d = reach(c, spec.reach_side, f)
    cells = contiguous(live, spec, contiguity, engine) if d <= spec.reach_side or contiguity == "corner" else grow(live, bottom, spec, c, d, engine=engine)
    found = summarise(cells, spec, q.area)
    return in_regions(cells, found), found
