"""SQL functions, table functions and views for users of plain SQL."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from ..spec import GridSpec


@udtf(returnType="dx: int, dy: int")
class CellsInDisc:
    """Offsets of cells whose centres lie within r cells."""

    def eval(self, r: int):
        for i in range(-r, r + 1):
            for j in range(-r, r + 1):
                if i * i + j * j <= r * r:
                    yield i, j


def key_expression(spec: GridSpec, x: str, y: str) -> str:
    terms = [f"(({v} div {spec.branch**j}) % {spec.branch}) * {spec.fan_out**j * spec.branch**k}L" for j in range(spec.levels - 1) for k, v in enumerate((x, y))]
    return " + ".join(terms) or "0L"


def install(spark: SparkSession, spec: GridSpec) -> None:
    """cell_key(ix, iy) as a temporary SQL function, and cells_in_disc(r) as a table function."""
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION cell_key(ix BIGINT, iy BIGINT) RETURNS BIGINT RETURN {key_expression(spec, 'ix', 'iy')}")
    spark.udtf.register("cells_in_disc", CellsInDisc)


def views(spark: SparkSession, pyramid) -> None:
    """pyramid (all levels) and pyramid_level_i."""
    pyramid.table().createOrReplaceTempView("pyramid")
    for level, df in pyramid.levels.items():
        df.createOrReplaceTempView(f"pyramid_level_{level}")


def arrow_statistics(rows: DataFrame, key: str, value: str) -> DataFrame:
    """``(key, m, s)`` from count, sum and centred squares of each Arrow batch, pooled by built-in aggregates."""

    def partial(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import pyarrow.compute as pc

        for b in batches:
            t = pa.table({"k": b.column(0), "v": pc.cast(b.column(1), pa.float64())}).filter(pc.field("v").is_valid())
            g = t.group_by("k").aggregate([("v", "count"), ("v", "mean"), ("v", "stddev")])
            n, m, s = (g.column(f"v_{x}").combine_chunks() for x in ("count", "mean", "stddev"))
            yield from pa.table({"k": g.column("k"), "n": n, "m": m, "s": s}).to_batches()

    kind = dict(rows.dtypes)[key]
    parts = rows.select(F.col(key).alias("k"), F.col(value).alias("v")).mapInArrow(partial, f"k {kind}, n long, m double, s double")
    mean = F.sum(F.col("n") * F.col("m")) / F.sum("n")
    second = F.sum(F.col("n") * (F.col("s") * F.col("s") + F.col("m") * F.col("m"))) / F.sum("n")
    return parts.groupBy(F.col("k").alias(key)).agg(mean.alias("m"), F.sqrt(F.greatest(second - mean * mean, F.lit(0.0))).alias("s"))
