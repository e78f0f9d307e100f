"""Share intervals of cells, and their labels, as Spark SQL text over a cell's statistics."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import formulas, quantiles
from ..functions.quantiles import let
from ..spec import INF, AttrCondition, GridSpec, Interval, RegionQuery, number


@dataclass(frozen=True)
class Level:
    """A confidence level as texts: both tail probabilities and the normal quantile; literals, or columns of parameters."""

    low: str
    high: str
    z: str

    @classmethod
    def of(cls, alpha: float) -> Level:
        return cls(number(alpha / 2), number(1 - alpha / 2), number(formulas.norm_ppf(1 - alpha / 2)))


def share_texts(attr: str, within: Interval) -> dict[str, str]:
    """Share of an attribute inside an interval under each law, as expression text over the cell's struct."""
    return _share_texts(attr, within.lo, within.hi)


def _share_texts(attr: str, lo: float | str, hi: float | str) -> dict[str, str]:
    f = lambda k: f"a_{attr}.{k}"
    return {
        "NORMAL": formulas.share_normal(f("m"), f("s"), lo, hi),
        "UNIFORM": formulas.share_uniform(f("min"), f("max"), lo, hi),
        "EXPONENTIAL": formulas.share_exponential(f("m"), lo, hi),
    }


def interval_given_share(n: str, p: str, alpha: float | Level) -> str:
    """Central interval of a share p of n objects, as an array of two: binomial up to 30, then normal, or Poisson of the
    rarer side."""
    t = alpha if isinstance(alpha, Level) else Level.of(alpha)
    rare = let(f"{n} * {p}", "lam", quantiles.poisson(n, "lam", t.low, t.high))
    common = let(f"{n} * (1D - {p})", "lam", f"transform(reverse({quantiles.poisson(n, 'lam', t.low, t.high)}), q -> 1D - q)")
    gauss = let(f"{t.z} * sqrt({p} * (1D - {p}) / {n})", "half", f"array(greatest(0D, {p} - half), least(1D, {p} + half))")
    return f"CASE WHEN {n} <= 30 THEN {quantiles.binomial(n, p, t.low, t.high)} WHEN {n} * {p} < 5 THEN {rare} WHEN {n} * (1D - {p}) < 5 THEN {common} ELSE {gauss} END"


def interval_text(attr: str, lo: float | str, hi: float | str, alpha: float | Level, bound: str = "sound", guard: str = "none", law: bool = True) -> str:
    """``[p1, p2]`` of the share of an attribute between lo and hi, numbers or columns, from a cell's statistics.

    guard="minmax": the least and largest value decide certain cells first. law=False: distribution-free for all cells.
    Every part is bound once, so the expression stays small; cells pay for their own case only, since CASE is lazy.
    """
    a = f"a_{attr}"
    texts = _share_texts(attr, lo, hi)
    own = f"array({', '.join(formulas.chebyshev(f'{a}.m', f'{a}.s', lo, hi, bound))})"
    if law:
        share = f"CASE {a}.fit WHEN 'NORMAL' THEN {texts['NORMAL']} WHEN 'UNIFORM' THEN {texts['UNIFORM']} WHEN 'EXPONENTIAL' THEN {texts['EXPONENTIAL']} END"
        lawful = let(f"named_struct('n', {a}.n, 'p', {share})", "x", interval_given_share("x.n", "x.p", alpha))
        own = f"CASE WHEN {a}.fit = 'NONE' THEN {own} ELSE {lawful} END"
    if guard == "minmax":
        least, most = formulas.text_of(lo), formulas.text_of(hi)
        own = f"CASE WHEN {a}.max < {least} OR {a}.min > {most} THEN array(0D, 0D) WHEN {a}.min >= {least} AND {a}.max <= {most} THEN array(1D, 1D) ELSE {own} END"
    return f"CASE WHEN {a}.n > 0 THEN {own} ELSE array(0D, 0D) END"


def share_interval(c: AttrCondition, alpha: float, bound: str = "sound", guard: str = "none", law: bool = True) -> Column:
    """``[p1, p2]`` of a condition; see ``interval_text``."""
    return F.expr(interval_text(c.attr, c.within.lo, c.within.hi, alpha, bound, guard, law))


def label_text(q: RegionQuery, spec: GridSpec, bottom: str, rule: str = "product", bound: str = "sound", guard: str = "none", inner: str = "law") -> str:
    """A struct of ``p1``, ``p2`` (of the first condition), ``live`` and ``certain``; ``bottom``: text, whether a cell is one.

    product: p2 times n reaches area x density x share on every level; a necessary filter. separate: at the bottom, density
    and share must also hold each by itself. Upper ends of density and share prune nothing above the bottom.
    """
    if rule not in ("product", "separate"):
        raise ValueError(f"no rule named {rule}")
    live, certain, ivs = ["true"], ["true"], []

    def at_bottom(test: str) -> str:
        return f"(NOT ({bottom}) OR {test})"

    for k, c in enumerate(q.conditions):
        lo, hi = c.within.lo, c.within.hi
        iv = interval_text(c.attr, lo, hi, q.alpha, bound, guard)
        if inner == "conservative":
            iv = f"CASE WHEN {bottom} THEN {iv} ELSE {interval_text(c.attr, lo, hi, q.alpha, bound, 'minmax', False)} END"
        ivs.append(iv)
        a, b, n, need = f"get(get(v, {k}), 0)", f"get(get(v, {k}), 1)", f"a_{c.attr}.n", number(q.threshold(c, spec.area))
        live.append(f"{b} * {n} >= {need}")
        certain.append(f"{a} * {n} >= {need}")
        if rule == "separate":
            live.append(at_bottom(f"{b} >= {number(c.percent.lo)}"))
            certain.append(at_bottom(f"{a} >= {number(c.percent.lo)}"))
        if c.percent.hi < 1:
            live.append(at_bottom(f"{a} <= {number(c.percent.hi)}"))
            certain.append(at_bottom(f"{b} <= {number(c.percent.hi)}"))
    if q.density:
        dense = f"n >= {number(q.density.lo * spec.area)}"
        live.append(dense if not q.conditions else at_bottom(dense) if rule == "separate" else "true")
        if q.density.hi < INF:
            live.append(at_bottom(Interval(hi=q.density.hi * spec.area, hi_open=q.density.hi_open).holds("n")))
    live_text = " AND ".join(live)
    return let(f"array({', '.join(ivs) or 'array(1D, 1D)'})", "v", f"named_struct('p1', get(get(v, 0), 0), 'p2', get(get(v, 0), 1), 'live', {live_text}, 'certain', {live_text} AND {' AND '.join(certain)})")


def labelled(cells: DataFrame, q: RegionQuery, spec: GridSpec, bottom: bool | str, rule: str = "product", bound: str = "sound", guard: str = "none", inner: str = "law") -> DataFrame:
    """``cells`` with ``p1``, ``p2``, ``live`` and ``certain``; see ``label_text``. Cells of several levels are labelled in one
    projection, with a text such as "level = 7" for ``bottom``."""
    text = label_text(q, spec, bottom if isinstance(bottom, str) else str(bottom).lower(), rule, bound, guard, inner)
    return cells.withColumn("__label", F.expr(text)).select(*cells.columns, "__label.*")


def inside(place, spec: GridSpec, level: int | str, whole: bool | str) -> Column:
    """Cells of a level that overlap a place, or lie in it whole; level may be a column, whole a condition."""
    overlap, within = [], []
    for i, low, side, a, b in zip(spec.indexes, spec.low, spec.side, place.low, place.high):
        w = number(side / spec.across(level)) if isinstance(level, int) else f"({number(side)} / pow({number(spec.branch)}, {level} - 1))"
        start, end = f"{number(low)} + {i} * {w}", f"{number(low)} + ({i} + 1) * {w}"
        within.append(f"{start} >= {number(a - 1e-9)} AND {end} <= {number(b + 1e-9)}")
        overlap.append(f"{start} < {number(b)} AND {end} > {number(a)}")
    if isinstance(whole, bool):
        return F.expr(" AND ".join(within if whole else overlap))
    return F.expr(f"CASE WHEN {whole} THEN {' AND '.join(within)} ELSE {' AND '.join(overlap)} END")


def axis_ranges(place, spec: GridSpec) -> str:
    """A place as ranges on the coordinates themselves, which reach the scan."""
    return " and ".join(f"{d} >= {number(a)} and {d} < {number(b)}" for d, a, b in zip(spec.dims, place.low, place.high))
