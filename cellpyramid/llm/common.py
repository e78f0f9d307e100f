"""Helpers that the training-data operators share."""

from __future__ import annotations

import tempfile
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: UTF-8 bytes to words: A-Z to a-z, everything that is not a letter, digit or non-ASCII byte to a space.
PLAIN_WORDS = bytes(
    b + 32 if 65 <= b <= 90 else b if b >= 128 or 48 <= b <= 57 or 97 <= b <= 122 else 32 for b in range(256)
)


def table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    """The named columns of a table, read through Spark (any file system), missing ones as an error."""
    return spark.read.parquet(f"{sf_dir.rstrip('/')}/{name}.parquet").select(*columns)


def shared_folder(spark: SparkSession) -> str:
    """The folder that all executors share, from spark.checkpoint.dir. Where it is unset, a private one in local mode, and an
    error on a cluster, whose executors would each see another folder."""
    sc = spark.sparkContext
    named = sc.getConf().get("spark.checkpoint.dir")
    if sc.getCheckpointDir() is None:
        if not named and not sc.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        sc.setCheckpointDir(named or tempfile.mkdtemp(prefix="checkpoint-"))
    return (named or sc.getCheckpointDir()).rstrip("/")


def remove(spark: SparkSession, *uris: str) -> None:
    """Delete folders or files of any file system that Spark knows; those that are not there are passed over."""
    for uri in uris:
        path = spark._jvm.org.apache.hadoop.fs.Path(uri)
        path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def content(spark: SparkSession, path: str) -> bytes:
    """Bytes of a small file that the driver sees, or that Spark can read; executors get them with the job."""
    if "://" not in path:
        with open(path, "rb") as f:
            return f.read()
    return bytes(spark.read.format("binaryFile").load(path).select("content").first()["content"])


def durable(df: DataFrame) -> DataFrame:
    """Cut lineage with a reliable checkpoint in the shared folder."""
    shared_folder(df.sparkSession)
    return df.checkpoint(eager=True)


def plain_words(text: bytes | None) -> list[bytes]:
    """Lower-cased words of letters, digits and non-ASCII characters; none for null."""
    return text.translate(PLAIN_WORDS).split() if text else []


def small_batches(spark: SparkSession, rows: int = 1000) -> None:
    """Arrow batches of so many rows, unless the session asks for another number than Spark's own default of 10,000.

    Batches are counted in rows, so their bytes follow the texts: a batch is held by the JVM and by Python at once.
    """
    if spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch") == "10000":
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(rows))


def map_rows(
    df: DataFrame, schema: str, make: Callable[[], Callable[[pa.RecordBatch], dict[str, list]]]
) -> DataFrame:
    """Arrow batches through a function built once per task; ``make()`` returns batch -> columns of ``schema``."""
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import StructType

    small_batches(df.sparkSession)
    out = to_arrow_schema(StructType.fromDDL(schema))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        work = make()
        for batch in (part for whole in batches for part in slices(whole)):
            if batch.num_rows:
                columns = work(batch)
                yield pa.RecordBatch.from_arrays(
                    [x if isinstance(x := columns[f.name], pa.Array) else pa.array(x, f.type) for f in out], schema=out
                )

    return df.mapInArrow(run, schema)


def slices(batch: pa.RecordBatch, most_bytes: int = 8_000_000) -> Iterator[pa.RecordBatch]:
    """A batch in slices of about so many bytes, so that what a task holds does not follow the batch size."""
    step = max(1, int(batch.num_rows * most_bytes / max(1, batch.nbytes)))
    for at in range(0, batch.num_rows, step):
        yield batch.slice(at, step)


def raw(batch: pa.RecordBatch, column: str) -> list[bytes | None]:
    """UTF-8 bytes of a string column, without decoding."""
    return batch.column(column).cast(pa.binary()).to_pylist()


def lower_ascii(column) -> F.Column:
    """A-Z to a-z, nothing else; null is the empty text."""
    return F.translate(F.coalesce(column, F.lit("")), "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
