"""Pyramids of streams: incremental maintenance, windows, sessions, late rows."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import grid, stats
from ..plans.pyramid import Pyramid
from ..spec import BuildOptions, GridSpec


def read_events(spark: SparkSession, folder: str, files_per_batch: int = 1, glob: str = "events.parquet") -> DataFrame:
    """A stream of Parquet files; ts becomes a timestamp with time zone, as watermarks need."""
    schema = spark.read.option("pathGlobFilter", glob).parquet(folder).schema
    rows = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).option("pathGlobFilter", glob).parquet(folder)
    return rows.withColumn("ts", F.col("ts").cast("timestamp"))


def maintain(stream: DataFrame, path: str, spec: GridSpec, attrs: Sequence[str], checkpoint: str):
    """Keep bottom cells of a stream under ``path``: a folder for each batch, written anew if a batch is replayed.

    Bottom rows of batches are pooled when they are read, so a replayed batch counts once and nothing is updated in place.
    """
    def step(batch: DataFrame, batch_id: int) -> None:
        stats.bottom(batch, spec, attrs).write.mode("overwrite").parquet(f"{path}/batch={batch_id}")

    return stream.writeStream.foreachBatch(step).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def current(spark: SparkSession, path: str, spec: GridSpec, attrs: Sequence[str]) -> Pyramid:
    """The pyramid of all batches so far: batches of a cell are pooled by sums, with map-side combination."""
    rows = spark.read.parquet(path).drop("batch")
    keys = list(spec.indexes)
    sums = []
    for a in attrs:
        n, m = F.col(f"a_{a}.n"), F.coalesce(F.col(f"a_{a}.m"), F.lit(0.0))
        sums += [F.sum(n).alias(f"__n_{a}"), (F.sum(n * m) / F.sum(n)).alias(f"__m_{a}"), F.min(f"a_{a}.min").alias(f"__lo_{a}"), F.max(f"a_{a}.max").alias(f"__hi_{a}")]
    means = rows.groupBy(*keys).agg(F.sum("n").alias("n"), *sums)
    spread = rows.join(means.select(*keys, *[f"__m_{a}" for a in attrs]), keys).groupBy(*keys).agg(
        F.count("*").alias("__batches"),
        *[F.sum(F.coalesce(F.col(f"a_{a}.n") * (F.pow(f"a_{a}.s", F.lit(2)) + F.pow(F.col(f"a_{a}.m") - F.col(f"__m_{a}"), 2)), F.lit(0.0))).alias(f"__q_{a}") for a in attrs],
    )
    low = means.join(spread, keys).select(*keys, "n", *[
        F.struct(F.col(f"__n_{a}").alias("n"), F.col(f"__m_{a}").alias("m"), F.sqrt(F.col(f"__q_{a}") / F.when(F.col(f"__n_{a}") > 0, F.col(f"__n_{a}"))).alias("s"),
                 F.col(f"__lo_{a}").alias("min"), F.col(f"__hi_{a}").alias("max"), F.lit("NONE").alias("fit")).alias(f"a_{a}") for a in attrs
    ])
    return Pyramid.above(low, spec, BuildOptions(tuple(attrs)))


def closed(stream: DataFrame, folder: str, at: str = "2999-01-01") -> DataFrame:
    """A stream of finite input with a last row far in the future, whose other columns are zero or null: it moves the
    watermark past every window, so that append mode writes each of them once. Its own window stays open."""
    spark = stream.sparkSession
    end = spark.createDataFrame([(at,)], "ts string").select(*[F.col("ts").cast("timestamp").alias("ts") if f.name == "ts" else F.lit(0.0 if f.dataType.simpleString() == "double" else None).cast(f.dataType).alias(f.name) for f in stream.schema])
    end.coalesce(1).write.mode("overwrite").parquet(folder)
    return stream.unionByName(spark.readStream.schema(end.schema).parquet(folder))


def windowed(rows: DataFrame, spec: GridSpec, size: str, slide: str | None = None, watermark: str = "1 hour") -> DataFrame:
    """Counts of cells in tumbling or sliding windows of ``ts``; rows later than the watermark are dropped in append mode."""
    placed = grid.assign(rows.withWatermark("ts", watermark), spec)
    return placed.groupBy(F.window("ts", size, slide) if slide else F.window("ts", size), *spec.indexes).agg(F.count("*").alias("n"), F.avg("value").alias("m")).select(F.col("window.start").alias("start"), *spec.indexes, "n", "m")


def sessions(rows: DataFrame, gap: str = "6 hours", watermark: str = "1 hour") -> DataFrame:
    """Sessions of a user: events less than ``gap`` apart."""
    return rows.withWatermark("ts", watermark).groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n")).select(F.col("session_window.start").alias("start"), F.col("session_window.end").alias("end"), "user_id", "n")


def deduplicated(rows: DataFrame, watermark: str = "3 days") -> DataFrame:
    """Each event once, within the watermark."""
    return rows.withWatermark("ts", watermark).dropDuplicatesWithinWatermark(["event_id"])


def collect(stream: DataFrame, path: str, checkpoint: str, mode: str = "append") -> DataFrame:
    """Run what is available to the end into Parquet and read it; replays of a batch do not repeat rows there."""
    q = stream.writeStream.format("parquet").option("path", path).option("checkpointLocation", checkpoint).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return stream.sparkSession.read.schema(stream.schema).parquet(path)
