"""Going back to the points inside live cells."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..spec import GridSpec, RegionQuery
from . import grid, label


def candidates(points: DataFrame, live: DataFrame, spec: GridSpec, q: RegionQuery) -> DataFrame:
    """Points inside live cells. A location reaches the scan as ranges on the coordinates; the rest is a semi-join on cells."""
    if q.location:
        points = points.where(label.axis_ranges(q.location, spec))
    return grid.assign(points, spec).join(live.select(*spec.indexes), list(spec.indexes), "left_semi")


def exact(points: DataFrame, live: DataFrame, spec: GridSpec, q: RegionQuery) -> DataFrame:
    """``(ix, iy, n, ok)`` of live cells from their points: ok if density and every share hold exactly."""
    inside = candidates(points, live, spec, q)
    own = [F.count("*").alias("n")]
    for k, c in enumerate(q.conditions):
        v = F.when(~F.isnan(F.col(c.attr).cast("double")), F.col(c.attr).cast("double"))
        own += [F.count(v).alias(f"__n{k}"), F.count_if(v.isNotNull() & F.expr(c.within.holds(f"cast({c.attr} as double)"))).alias(f"__k{k}")]
    found = inside.groupBy(*spec.indexes).agg(*own)
    checks = [F.expr(q.density.holds(f"n / {spec.area!r}e0" if "e" not in repr(spec.area) else f"n / {spec.area!r}"))] if q.density else []
    for k, c in enumerate(q.conditions):
        share = F.col(f"__k{k}") / F.when(F.col(f"__n{k}") > 0, F.col(f"__n{k}"))
        checks.append(F.coalesce(share.between(c.percent.lo, c.percent.hi), F.lit(False)))
    ok = reduce(lambda a, b: a & b, checks, F.lit(True))
    return found.select(*spec.indexes, "n", ok.alias("ok"))


def fallback(spark: SparkSession, points: DataFrame, live: DataFrame, spec: GridSpec, q: RegionQuery, sql: str) -> DataFrame:
    """Any SQL over the points of live cells, which the text calls {candidates}."""
    return spark.sql(sql, candidates=candidates(points, live, spec, q))
