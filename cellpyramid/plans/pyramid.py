"""The pyramid: build, store, load, merge."""

from __future__ import annotations

import dataclasses
import json
from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import fit as fits
from ..operators import grid, stats
from ..operators.components import durable
from ..spec import BuildOptions, GridSpec


@dataclass
class Pyramid:
    """Levels 1 (root) to ``spec.levels`` (bottom) of cells with statistics; without rows for empty cells."""

    spec: GridSpec
    options: BuildOptions
    levels: dict[int, DataFrame]
    _joined: dict[tuple[int, int], DataFrame] = field(default_factory=dict, repr=False, compare=False)

    def cells(self, first: int, last: int) -> DataFrame:
        """Cells of some levels as one table with their level, kept for later queries.

        Several levels meet in a few tasks: a projection above is then planned once and not pushed into each of them.
        """
        if (first, last) not in self._joined:
            parts = [self.levels[k].selectExpr(f"{k} AS level", *self.levels[first].columns) for k in range(first, last + 1)]
            self._joined[first, last] = reduce(DataFrame.union, parts).coalesce(4) if len(parts) > 1 else parts[0]
        return self._joined[first, last]

    @classmethod
    def build(cls, points: DataFrame, spec: GridSpec, options: BuildOptions = BuildOptions(), tested: bool = True) -> Pyramid:
        """One pass over the points (a second one for attributes whose fit is tested), then one small exchange a level."""
        low = stats.bottom(points, spec, options.attrs, options.fit)
        for a in options.attrs:
            if tested and options.fit.get(a) == "test":
                low = fits.with_fit(low, fits.chi2_fit(points, low, spec, a, n_bins=options.bins, level=options.level, min_n=options.min_n), spec, a)
        return cls.above(low, spec, options)

    @classmethod
    def above(cls, low: DataFrame, spec: GridSpec, options: BuildOptions = BuildOptions()) -> Pyramid:
        """A pyramid over given bottom cells."""
        levels = {spec.levels: low}
        for level in range(spec.levels - 1, 0, -1):
            levels[level] = stats.roll_up(levels[level + 1], spec, options.attrs, options)
        return cls(spec, options, dict(sorted(levels.items())))

    def checkpoint(self) -> Pyramid:
        """Write every level to the session's checkpoint folder, from the bottom up: later plans scan it and no lineage grows."""
        levels = {self.spec.levels: durable(self.levels[self.spec.levels])}
        for level in range(self.spec.levels - 1, 0, -1):
            levels[level] = durable(stats.roll_up(levels[level + 1], self.spec, self.options.attrs, self.options))
        return Pyramid(self.spec, self.options, dict(sorted(levels.items())))

    def persist(self) -> Pyramid:
        """Keep all levels in memory, spilling to disk; each is computed from the one below."""
        for level in sorted(self.levels, reverse=True):
            self.levels[level] = self.levels[level].persist()
        self._joined.clear()
        return self

    def unpersist(self) -> None:
        for df in self.levels.values():
            df.unpersist()

    def table(self) -> DataFrame:
        """All levels as one table, with the interleaved key."""
        parts = [df.select(F.lit(level).alias("level"), grid.key(self.spec, level).alias("cell"), "*") for level, df in self.levels.items()]
        return reduce(DataFrame.unionByName, parts)

    def write(self, path: str) -> None:
        """Parquet by level, sorted by key (children of a key are contiguous, so key ranges skip files and row groups).
        The bottom is written first and read again, so upper levels never recompute the points."""
        spark = next(iter(self.levels.values())).sparkSession
        bottom = self.levels[self.spec.levels]
        self._save(bottom, self.spec.levels, path)
        stored = spark.read.parquet(f"{path}/level={self.spec.levels}").drop("cell")
        for level, df in Pyramid.above(stored, self.spec, self.options).levels.items():
            if level < self.spec.levels:
                self._save(df, level, path)
        meta = {"spec": dataclasses.asdict(self.spec), "options": dataclasses.asdict(self.options)}
        spark.createDataFrame([(json.dumps(meta),)], "meta string").coalesce(1).write.mode("overwrite").text(f"{path}-meta")

    def _save(self, df: DataFrame, level: int, path: str) -> None:
        keyed = df.select(grid.key(self.spec, level).alias("cell"), "*")
        keyed = keyed.coalesce(1) if level <= 8 else keyed.repartitionByRange("cell")
        keyed.sortWithinPartitions("cell").write.mode("overwrite").parquet(f"{path}/level={level}")

    @classmethod
    def load(cls, spark: SparkSession, path: str) -> Pyramid:
        meta = json.loads(spark.read.text(f"{path}-meta").first()[0])
        s, o = meta["spec"], meta["options"]
        spec = GridSpec(tuple(s["low"]), tuple(s["side"]), s["levels"], s["branch"], tuple(s["dims"]))
        options = BuildOptions(**{**o, "attrs": tuple(o["attrs"])})
        return cls(spec, options, {level: spark.read.parquet(f"{path}/level={level}").drop("cell") for level in range(1, spec.levels + 1)})

    def merge(self, delta: DataFrame) -> Pyramid:
        """The pyramid of the points so far and new ones: bottom rows of both are pooled by cell, upper levels follow.

        Inserts only: least and largest values cannot be taken back. The fit of a cell with new points is the declared
        one, or none until it is tested again.
        """
        new = stats.bottom(delta, self.spec, self.options.attrs, self.options.fit)
        both = self.levels[self.spec.levels].unionByName(new)
        o = self.options
        joined = both.groupBy(*self.spec.indexes).agg(F.sum("n").alias("n"), *[F.collect_list(f"a_{a}").alias(f"c_{a}") for a in o.attrs])
        low = joined.select(*self.spec.indexes, "n", *[
            F.struct(*[stats.pooled(F.col(f"c_{a}"))[k].alias(k) for k in ("n", "m", "s", "min", "max")],
                     F.when(F.size(F.array_distinct(F.transform(f"c_{a}", lambda c: c["fit"]))) == 1, F.element_at(f"c_{a}", 1)["fit"]).otherwise("NONE").alias("fit")).alias(f"a_{a}")
            for a in o.attrs
        ])
        return Pyramid.above(low, self.spec, o)
