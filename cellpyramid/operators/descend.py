"""Labelling of cells: level by level from the top, flat, or of many queries at once."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import formulas
from ..functions.quantiles import let
from ..plans.pyramid import Pyramid
from ..spec import INF, GridSpec, RegionQuery
from . import label

#: Levels of up to so many cells, were all occupied, are walked on the driver and sent to tasks.
UPPER = 50_000


def labelled_levels(p: Pyramid, q: RegionQuery, first: int, last: int, rule: str = "product", bound: str = "sound", guard: str = "none", inner: str = "law") -> DataFrame:
    """Cells of levels ``first`` to ``last`` with their labels, in one projection: only the bottom's extra tests differ."""
    cells, bottom = p.cells(first, last), f"level = {p.spec.levels}" if first < last else str(first == p.spec.levels).lower()
    if q.location:
        cells = cells.where(label.inside(q.location, p.spec, "level", bottom) if first < last else label.inside(q.location, p.spec, first, first == p.spec.levels))
    return label.labelled(cells, q, p.spec, bottom, rule, bound, guard, inner)


def flat(p: Pyramid, q: RegionQuery, rule: str = "product", bound: str = "sound", guard: str = "none") -> DataFrame:
    """Live bottom cells by labelling all of them."""
    q.validate(p.spec)
    return labelled_levels(p, q, p.spec.levels, p.spec.levels, rule, bound, guard).where("live").drop("level")


def _below(cells: DataFrame, parents: DataFrame, spec: GridSpec, keys: tuple[str, ...] = ()) -> DataFrame:
    """Cells whose parent is among ``parents``: a semi-join on keys alone, broadcast by its size."""
    up = [F.floor(F.col(i) / spec.branch).cast("long") == F.col(f"__p{i}") for i in spec.indexes] + [F.col(k) == F.col(f"__p{k}") for k in keys]
    named = parents.select(*[F.col(i).alias(f"__p{i}") for i in (*spec.indexes, *keys)])
    return cells.join(named, reduce(lambda a, b: a & b, up), "left_semi")


def _walk(rows: list, spec: GridSpec, first: int, last: int, keys: tuple[str, ...] = ()) -> dict[int, list[tuple]]:
    """``(index..., keys..., live)`` of the cells of each level whose ancestors from ``first`` on are live."""
    by_level: dict[int, list[tuple]] = {k: [] for k in range(first, last + 1)}
    for r in rows:
        by_level[r["level"]].append((*[r[i] for i in (*spec.indexes, *keys)], r["live"]))
    out, parents, d = {}, None, len(spec.indexes)
    for k in range(first, last + 1):
        out[k] = [c for c in by_level[k] if parents is None or (*[i // spec.branch for i in c[:d]], *c[d:-1]) in parents]
        parents = {c[:-1] for c in out[k] if c[-1]}
    return out


def _upper_end(p: Pyramid) -> int:
    """The deepest layer above the bottom whose cells, were all occupied, stay within ``UPPER``; 0 if there is none."""
    return max([0, *(k for k in range(1, p.spec.levels) if p.spec.fan_out ** (k - 1) <= UPPER)])


def levelwise(p: Pyramid, q: RegionQuery, start: int | str = 1, rule: str = "product", bound: str = "sound", guard: str = "none", inner: str = "law", visits: dict | None = None) -> DataFrame:
    """Live bottom cells by descent from layer ``start``: only children of live cells are looked at.

    Layers of up to ``UPPER`` cells are labelled in one projection, their keys are collected (a bounded number) and walked
    on the driver, and the live ones prune the next layer by a semi-join that is sent to all tasks. Deeper layers are one
    semi-join each, which Catalyst broadcasts or shuffles by measured size. start="auto": ``auto_start``.
    inner="conservative" prunes above the bottom only by bounds that no qualifying cell below can break. ``visits``: filled
    with the examined cells of each level.
    """
    q.validate(p.spec)
    start = auto_start(p) if start == "auto" else start
    if not 1 <= start <= p.spec.levels:
        raise ValueError("the start must be a level of the pyramid")
    how = {"rule": rule, "bound": bound, "guard": guard, "inner": inner}
    spark, parents, level = next(iter(p.levels.values())).sparkSession, None, start
    names = ", ".join(f"{i} long" for i in p.spec.indexes)
    if start <= (end := _upper_end(p)):
        upper = labelled_levels(p, q, start, end, **how).select("level", *p.spec.indexes, "live")
        walked = _walk((upper if visits is not None else upper.where("live")).collect(), p.spec, start, end)
        if visits is not None:
            visits.update({k: spark.createDataFrame(v, names + ", live boolean") for k, v in walked.items()})
        parents, level = spark.createDataFrame([c[:-1] for c in walked[end] if c[-1]], names), end + 1
    for k in range(level, p.spec.levels + 1):
        cells = labelled_levels(p, q, k, k, **how).drop("level")
        if parents is not None:
            cells = _below(cells, parents, p.spec)
        if visits is not None:
            visits[k] = cells
        parents = cells.where("live")
    return parents


def auto_start(p: Pyramid, most: int = UPPER) -> int:
    """The deepest layer whose cells, were all occupied, stay within ``most``: upper layers then cost more than they save.

    A pyramid of few bottom cells is labelled flat. Fewer layers can only dismiss fewer cells falsely.
    """
    level = 1
    while level < p.spec.levels and p.spec.fan_out**level <= most:
        level += 1
    return level


# ---------------------------------------------------------------------------------------------- many queries


@dataclass(frozen=True)
class Parameters:
    """Queries of one form, as rows of a small table."""

    attr: str
    rows: list[tuple]  #: number, ends of the range, tail probabilities, normal quantile, least objects

    @classmethod
    def of(cls, queries: dict[int, RegionQuery], spec: GridSpec) -> Parameters | None:
        """The table of queries that differ in numbers only: one condition on one attribute, no place, no upper ends."""
        if not queries or any(len(q.conditions) != 1 or q.location or q.conditions[0].percent.hi < 1 or q.density and q.density.hi < INF for q in queries.values()):
            return None
        if len({q.conditions[0].attr for q in queries.values()}) > 1:
            return None
        rows = []
        for k, q in queries.items():
            q.validate(spec)
            c = q.conditions[0]
            rows.append((k, float(c.within.lo), float(c.within.hi), q.alpha / 2, 1 - q.alpha / 2, formulas.norm_ppf(1 - q.alpha / 2), q.threshold(c, spec.area)))
        return cls(next(iter(queries.values())).conditions[0].attr, rows)

    def table(self, spark) -> DataFrame:
        return F.broadcast(spark.createDataFrame(self.rows, "query_id long, __lo double, __hi double, __low double, __high double, __z double, __need double"))


def levelwise_many(p: Pyramid, params: Parameters, start: int | str = 1, bound: str = "sound", guard: str = "none") -> DataFrame:
    """``(query_id, index...)``: live bottom cells of all queries by one descent; cells meet the parameters in a product with
    their small table, and each layer is labelled once for all of them."""
    spark = next(iter(p.levels.values())).sparkSession
    start = auto_start(p) if start == "auto" else start
    iv = label.interval_text(params.attr, "__lo", "__hi", label.Level("__low", "__high", "__z"), bound, guard)
    live = let(iv, "v", f"get(v, 1) * a_{params.attr}.n >= __need")

    def labels(first: int, last: int) -> DataFrame:
        return p.cells(first, last).join(params.table(spark)).select("level", "query_id", *p.spec.indexes, F.expr(live).alias("live")).where("live")

    parents, level = None, start
    # the keys of all queries' upper layers together stay within a few times UPPER
    most = UPPER * 4 // max(1, len(params.rows))
    end = max([0, *(k for k in range(1, p.spec.levels) if p.spec.fan_out ** (k - 1) <= most)])
    if start <= end:
        walked = _walk(labels(start, end).collect(), p.spec, start, end, ("query_id",))
        rows = [c[:-1] for c in walked[end]]
        parents, level = spark.createDataFrame(rows, ", ".join(f"{i} long" for i in p.spec.indexes) + ", query_id long"), end + 1
    for k in range(level, p.spec.levels + 1):
        cells = labels(k, k)
        parents = cells if parents is None else _below(cells, parents, p.spec, ("query_id",))
    return parents.select("query_id", *p.spec.indexes)


# ---------------------------------------------------------------------------------------------- measures


def examined(p: Pyramid, q: RegionQuery, start: int | str = 1, **how) -> DataFrame:
    """``(level, visited, live)`` of a descent."""
    visits: dict[int, DataFrame] = {}
    levelwise(p, q, start, visits=visits, **how)
    parts = [df.agg(F.count("*").alias("visited"), F.count_if("live").alias("live")).select(F.lit(level).alias("level"), "visited", "live") for level, df in visits.items()]
    return reduce(DataFrame.unionByName, parts)


def false_dismissals(p: Pyramid, q: RegionQuery, **how) -> DataFrame:
    """Bottom cells that flat labelling finds live and the descent loses."""
    return flat(p, q).join(levelwise(p, q, **how), list(p.spec.indexes), "left_anti")
