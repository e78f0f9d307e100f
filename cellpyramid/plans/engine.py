"""Whole queries: descent, refinement when asked for, regions, functions."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import descend, refine, regions
from ..spec import RegionQuery
from .pyramid import Pyramid


@dataclass
class Answer:
    live: DataFrame  #: live bottom cells
    cells: DataFrame  #: cells of the returned regions
    regions: DataFrame
    result: DataFrame  #: what the query returns: regions, or a function of each


def run(p: Pyramid, q: RegionQuery, points: DataFrame | None = None, exactness: str = "stats", start: int | str = "auto", rule: str = "product", bound: str = "sound",
        guard: str = "none", inner: str = "law", contiguity: str = "edge", f: float = 1.0, engine: str = "auto") -> Answer:
    """Answer a region query.

    stats: from the pyramid alone. refine: live cells are checked on their points. auto: only those that the interval
    leaves undecided are. Regions are contiguous live cells, or grown by density where a query's distance spans cells.
    The descent starts at the layer that ``descend.auto_start`` chooses unless ``start`` names one.
    """
    if exactness not in ("stats", "refine", "auto") or exactness != "stats" and points is None:
        raise ValueError("exactness is stats, refine or auto; the last two need points")
    live = descend.levelwise(p, q, start, rule, bound, guard, inner)
    if exactness != "stats":
        unsure = live if exactness == "refine" else live.where(~F.col("certain"))
        ok = refine.exact(points, unsure, p.spec, q).where("ok").select(*p.spec.indexes)
        checked = unsure.join(ok, list(p.spec.indexes), "left_semi")
        live = checked if exactness == "refine" else live.where("certain").unionByName(checked)
    cells, found = regions.from_live(live, p.levels[p.spec.levels], p.spec, q, contiguity, f, engine)
    name = q.returns[0].upper()
    if name == "REGION":
        result = found
    elif name in ("QUANTILE", "EXACT_RANGE"):
        if points is None:
            raise ValueError(f"{name} needs the points")
        result = regions.point_function(points, cells, p.spec, q, name.removeprefix("EXACT_"), *q.returns[1:])
    else:
        result = regions.function(cells, name, p.spec.area if name == "DENSITY" else q.returns[1] if len(q.returns) > 1 else None)
    return Answer(live, cells, found, result)


def run_many(p: Pyramid, queries: dict[int, RegionQuery], start: int | str = "auto", **how) -> DataFrame:
    """``(query_id, ix, iy)``: live cells of several queries over one pyramid.

    Queries that differ in numbers only are one descent over a product of cells with the small table of their parameters;
    others are a union of descents.
    """
    if not queries:
        raise ValueError("no queries")
    params = descend.Parameters.of(queries, p.spec)
    if params and not set(how) - {"bound", "guard"}:
        return descend.levelwise_many(p, params, start, **how)
    return reduce(DataFrame.unionByName, [descend.levelwise(p, q, start, **how).select(F.lit(k).cast("long").alias("query_id"), *p.spec.indexes) for k, q in queries.items()])
