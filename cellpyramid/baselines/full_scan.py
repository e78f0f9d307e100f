"""The expected answer from all points, without a pyramid."""

from __future__ import annotations

from pyspark.sql import DataFrame

from ..operators import label, refine, regions, stats
from ..spec import GridSpec, RegionQuery


def cells(points: DataFrame, spec: GridSpec, q: RegionQuery) -> DataFrame:
    """Bottom cells that meet density and shares exactly, with their statistics."""
    bottom = stats.bottom(points, spec, tuple(c.attr for c in q.conditions))
    if q.location:
        bottom = bottom.where(label.inside(q.location, spec, spec.levels, whole=True))
    ok = refine.exact(points, bottom, spec, q).where("ok").select(*spec.indexes)
    return bottom.join(ok, list(spec.indexes), "left_semi")


def run(points: DataFrame, spec: GridSpec, q: RegionQuery, contiguity: str = "edge", engine: str = "auto") -> tuple[DataFrame, DataFrame]:
    """Region cells and regions."""
    return regions.from_live(cells(points, spec, q), stats.bottom(points, spec), spec, q, contiguity, engine=engine)
