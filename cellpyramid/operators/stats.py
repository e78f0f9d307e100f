"""Cell statistics: bottom aggregation, roll-up, and the fit of parents."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..spec import FITS, BuildOptions, GridSpec
from . import grid


def _given(attr: str) -> Column:
    """The attribute's value, null for NaN, which no statistic counts."""
    v = F.col(attr).cast("double")
    return F.when(~F.isnan(v), v)


def bottom(points: DataFrame, spec: GridSpec, attrs: Sequence[str] = (), fit: dict[str, str] | None = None, level: int | None = None) -> DataFrame:
    """``(ix, iy, n, a_<attr> struct<n, m, s, min, max, fit>)``: one pass, one exchange of partial aggregates.

    s has divisor n, as the roll-up needs. Cells without objects have no row; an attribute without values in a cell has
    n = 0 and nulls.
    """
    placed = grid.assign(points, spec, level)
    own = [F.count("*").alias("n")]
    for a in attrs:
        v = _given(a)
        own += [F.count(v).alias(f"__n_{a}"), F.avg(v).alias(f"__m_{a}"), F.stddev_pop(v).alias(f"__s_{a}"), F.min(v).alias(f"__lo_{a}"), F.max(v).alias(f"__hi_{a}")]
    found = placed.groupBy(*spec.indexes).agg(*own)
    law = lambda a: (fit or {}).get(a, "NONE")
    return found.select(*spec.indexes, "n", *[
        F.struct(F.col(f"__n_{a}").alias("n"), F.col(f"__m_{a}").alias("m"), F.col(f"__s_{a}").alias("s"), F.col(f"__lo_{a}").alias("min"), F.col(f"__hi_{a}").alias("max"),
                 F.lit("NONE" if law(a) == "test" else law(a)).alias("fit")).alias(f"a_{a}")
        for a in attrs
    ])


def exact_sums(points: DataFrame, spec: GridSpec, attr: str, scale: int = 100, level: int | None = None) -> DataFrame:
    """Statistics of an attribute with two decimals from integer sums: independent of the order of tasks."""
    placed = grid.assign(points, spec, level).withColumn("__v", F.round(_given(attr) * scale).cast("decimal(18,0)"))
    found = placed.groupBy(*spec.indexes).agg(
        F.count("__v").alias("n"), F.sum("__v").alias("t"), F.sum((F.col("__v") * F.col("__v")).cast("decimal(28,0)")).alias("q"), F.min("__v").alias("lo"), F.max("__v").alias("hi")
    )
    n, t, q = F.col("n"), F.col("t").cast("decimal(30,0)"), F.col("q")
    spread = (n.cast("decimal(20,0)") * q.cast("decimal(34,0)") - (t * t).cast("decimal(38,0)")).cast("double")
    double = lambda c: F.col(c).cast("double") / scale
    return found.select(*spec.indexes, "n", (double("t") / n).alias("m"), (F.sqrt(F.greatest(spread, F.lit(0.0))) / n / scale).alias("s"), double("lo").alias("min"), double("hi").alias("max"))


def pooled(children: Column) -> Column:
    """n, m, s, min, max of an array of child structs, s in the centred form (stable where the printed one cancels)."""
    total = lambda f: F.aggregate(F.transform(children, f), F.lit(0.0), lambda a, x: a + x)
    n = F.aggregate(F.transform(children, lambda c: c["n"]), F.lit(0).cast("long"), lambda a, x: a + x)
    m = total(lambda c: F.coalesce(c["m"], F.lit(0.0)) * c["n"]) / F.when(n > 0, n)

    def spread(mean: Column) -> Column:
        return total(lambda c: F.coalesce(c["n"] * (c["s"] * c["s"] + (c["m"] - mean) * (c["m"] - mean)), F.lit(0.0)))

    kept = F.element_at(F.transform(F.array(m), lambda mean: F.struct(mean.alias("m"), F.sqrt(spread(mean) / F.when(n > 0, n)).alias("s"))), 1)
    return F.struct(
        n.alias("n"), kept["m"].alias("m"), kept["s"].alias("s"), F.array_min(F.transform(children, lambda c: c["min"])).alias("min"), F.array_max(F.transform(children, lambda c: c["max"])).alias("max")
    )


def parent_fit(children: Column, parent: Column, o: BuildOptions = BuildOptions()) -> Column:
    """``struct<dominant, conflict, fit>`` of a parent.

    The dominant law is the one followed by most objects (ties by the order of laws). A child whose mean or deviation is
    far from the parent's puts all objects in conflict; a near child of another law adds its own; conflicts above the
    limit leave no law.
    """
    weight = lambda law: F.aggregate(F.transform(F.filter(children, lambda c: c["fit"] == law), lambda c: c["n"]), F.lit(0).cast("long"), lambda a, x: a + x)
    best = F.array_max(F.array(*[F.struct(weight(law).alias("w"), F.lit(-k).alias("k")) for k, law in enumerate(FITS)]))
    dominant = F.element_at(F.array(*map(F.lit, FITS)), 1 - best["k"])
    near = lambda c: (F.abs(c["m"] - parent["m"]) <= o.mean_tol * parent["s"]) & (F.abs(c["s"] - parent["s"]) <= o.sd_tol * parent["s"])

    def judged(law: Column) -> Column:
        some = F.filter(children, lambda c: c["n"] > 0)
        strangers = F.aggregate(F.transform(F.filter(some, lambda c: c["fit"] != law), lambda c: c["n"]), F.lit(0).cast("long"), lambda a, x: a + x)
        conflict = F.when(F.exists(some, lambda c: ~near(c)), parent["n"]).otherwise(strangers)
        keep = (law != "NONE") & (conflict / F.when(parent["n"] > 0, parent["n"]) <= o.conflict_limit)
        return F.struct(law.alias("dominant"), conflict.alias("conflict"), F.when(keep, law).otherwise("NONE").alias("fit"))

    return F.element_at(F.transform(F.array(dominant), judged), 1)


def roll_up(cells: DataFrame, spec: GridSpec, attrs: Sequence[str] = (), o: BuildOptions = BuildOptions()) -> DataFrame:
    """Parents of one level's cells: at most fan-out children meet in a row, so one small exchange."""
    up = [F.floor(F.col(i) / spec.branch).cast("long").alias(i) for i in spec.indexes]
    grouped = cells.select(*up, "n", *[f"a_{a}" for a in attrs]).groupBy(*spec.indexes).agg(F.sum("n").alias("n"), *[F.collect_list(f"a_{a}").alias(f"c_{a}") for a in attrs])
    pooled_cols = grouped.select(*spec.indexes, "n", *[f"c_{a}" for a in attrs], *[pooled(F.col(f"c_{a}")).alias(f"p_{a}") for a in attrs])
    return pooled_cols.select(*spec.indexes, "n", *[
        F.struct(*[F.col(f"p_{a}.{k}").alias(k) for k in ("n", "m", "s", "min", "max")], parent_fit(F.col(f"c_{a}"), F.col(f"p_{a}"), o)["fit"].alias("fit")).alias(f"a_{a}")
        for a in attrs
    ])


def by_rollup(points: DataFrame, spec: GridSpec) -> DataFrame:
    """Counts of all levels in one pass by ROLLUP: an ablation, since each row is expanded once a level."""
    placed = grid.assign(points, spec)
    steps = []
    for level in range(2, spec.levels + 1):
        shrink = spec.branch ** (spec.levels - level)
        steps.append(F.struct(*[F.floor(F.col(i) / shrink).cast("long").alias(i) for i in spec.indexes]).alias(f"k{level}"))
    rolled = placed.select(*steps).rollup(*[f"k{level}" for level in range(2, spec.levels + 1)]).agg(F.count("*").alias("n"), F.grouping_id().alias("g"))
    depth = F.lit(spec.levels) - F.length(F.regexp_replace(F.bin("g"), "0", ""))
    last = F.coalesce(*[F.col(f"k{level}") for level in range(spec.levels, 1, -1)])
    return rolled.select(depth.cast("int").alias("level"), *[F.coalesce(last[i], F.lit(0)).alias(i) for i in spec.indexes], "n")
