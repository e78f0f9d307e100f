"""Goodness-of-fit of bottom cells by the chi-square test."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import formulas
from ..spec import FITS, GridSpec
from . import grid

# Parameters that each law takes from the data.
PARAMETERS = {"NORMAL": 2, "UNIFORM": 2, "EXPONENTIAL": 1}


def law_cdf(law: str, v: str, m: str, s: str, lo: str, hi: str) -> str:
    """Expression text of a law's distribution function with a cell's own parameters."""
    if law == "NORMAL":
        return f"(case when {s} > 0e0 then {formulas.norm_cdf(f'(({v} - {m}) / {s})')} else 0.5e0 end)"
    if law == "UNIFORM":
        return f"(case when {hi} > {lo} then ({v} - {lo}) / ({hi} - {lo}) else 0.5e0 end)"
    return f"(case when {m} > 0e0 then 1e0 - exp(-greatest(0e0, {v}) / {m}) else 0.5e0 end)"


def bins(points: DataFrame, cells: DataFrame, spec: GridSpec, attr: str, laws: Sequence[str] = tuple(PARAMETERS), n_bins: int = 8) -> DataFrame:
    """``(ix, iy, law, bin, observed, n)``: bins of equal probability under each law; a second pass over the points.

    The join is on the cell, whose rows the partial counts then shrink to bins x laws a cell, so a crowded cell costs
    one task's share of rows only while it is counted.
    """
    own = cells.select(*spec.indexes, F.col(f"a_{attr}.n").alias("n"), *[F.col(f"a_{attr}.{k}").alias(f"__{k}") for k in ("m", "s", "min", "max")])
    v = F.col(attr).cast("double")
    placed = grid.assign(points.where(v.isNotNull() & ~F.isnan(v)), spec).select(*spec.indexes, v.alias("__v"))
    joined = placed.join(own, list(spec.indexes))
    at = lambda law: F.expr(f"cast(least({n_bins - 1}, greatest(0, floor({law_cdf(law, '__v', '__m', '__s', '__min', '__max')} * {n_bins}))) as int)")
    each = joined.select(*spec.indexes, "n", F.explode(F.array(*[F.struct(F.lit(law).alias("law"), at(law).alias("bin")) for law in laws])).alias("e"))
    return each.groupBy(*spec.indexes, "n", F.col("e.law").alias("law"), F.col("e.bin").alias("bin")).agg(F.count("*").alias("observed"))


def chi2_fit(points: DataFrame, cells: DataFrame, spec: GridSpec, attr: str, laws: Sequence[str] = tuple(PARAMETERS), n_bins: int = 8, level: float = 0.05, min_n: int = 40) -> DataFrame:
    """``(ix, iy, fit, ratio)``: the law whose statistic stays furthest below its critical value; NONE if all are rejected
    or a cell has fewer than ``min_n`` values. ratio is the statistic over the critical value."""
    critical = {law: formulas.chi2_critical(n_bins - 1 - PARAMETERS[law], level) for law in laws}
    o, n = F.col("observed").cast("double"), F.col("n").cast("double")
    # the sum over all bins of (o - e)^2 / e with e = n / bins is bins / n * sum o^2 - n, empty bins included
    tested = bins(points, cells, spec, attr, laws, n_bins).groupBy(*spec.indexes, "n", "law").agg((F.sum(o * o) * n_bins / F.first(n) - F.first(n)).alias("chi2"))
    limit = F.element_at(F.create_map(*[F.lit(x) for law in laws for x in (law, critical[law])]), F.col("law"))
    order = F.element_at(F.create_map(*[F.lit(x) for k, law in enumerate(FITS) for x in (law, k)]), F.col("law"))
    ranked = tested.select(*spec.indexes, "n", "law", (F.col("chi2") / limit).alias("ratio"), order.alias("k"))
    best = ranked.groupBy(*spec.indexes, "n").agg(F.min(F.struct("ratio", "k", "law")).alias("b"))
    return best.select(*spec.indexes, F.when((F.col("b.ratio") <= 1) & (F.col("n") >= min_n), F.col("b.law")).otherwise("NONE").alias("fit"), F.col("b.ratio").alias("ratio"))


def with_fit(cells: DataFrame, found: DataFrame, spec: GridSpec, attr: str) -> DataFrame:
    """Bottom cells with the tested fit in place."""
    name = f"a_{attr}"
    joined = cells.join(found.select(*spec.indexes, F.col("fit").alias("__fit")), list(spec.indexes), "left")
    return joined.withColumn(name, F.col(name).withField("fit", F.coalesce("__fit", F.lit("NONE")))).drop("__fit")
