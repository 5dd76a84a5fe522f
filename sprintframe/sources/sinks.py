"""Writing results: files by format, by partition, by sorted bucket, as bucketed tables; and sinks for timing."""

from __future__ import annotations

import atexit
import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


_folders: list[tuple[SparkSession, str]] = []


def scratch(spark: SparkSession, name: str) -> str:
    """A new folder that all executors share: in spark.checkpoint.dir, or the warehouse where it is unset; it goes when the driver's Python ends."""
    where = spark.conf.get("spark.checkpoint.dir", None) or spark.conf.get("spark.sql.warehouse.dir")
    path = f"{where.rstrip('/')}/sprintframe-{name}-{uuid.uuid4().hex}"
    if not _folders:
        atexit.register(_clean)
    _folders.append((spark, path))
    return path


def _clean() -> None:
    for spark, path in _folders:
        if spark.sparkContext._jsc is None or spark.sparkContext._gateway is None:
            continue
        try:
            p = spark._jvm.org.apache.hadoop.fs.Path(path)
            p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)
        except Exception:  # noqa: BLE001  the JVM may have ended before this process
            return


def write(df: DataFrame, fmt: str, path: str, mode: str = "overwrite", **options: str) -> str:
    df.write.format(fmt).mode(mode).options(**options).save(path)
    return path


def write_partitioned(df: DataFrame, path: str, columns: list[str]) -> str:
    """One directory for each value, so that a filter on it reads only its files."""
    df.write.mode("overwrite").partitionBy(*columns).parquet(path)
    return path


def write_sorted(df: DataFrame, path: str) -> str:
    """One file for each partition of a sorted frame: footers then tell key ranges apart."""
    df.write.mode("overwrite").parquet(path)
    return path


def save_bucketed(df: DataFrame, name: str, buckets: int, columns: list[str]) -> str:
    """A table whose rows are stored by hash of the columns, so that joins on them move nothing."""
    df.write.mode("overwrite").bucketBy(buckets, *columns).sortBy(*columns).saveAsTable(name)
    return name


def noop(df: DataFrame) -> None:
    """Computes everything and keeps nothing."""
    df.write.format("noop").mode("overwrite").save()


def each_batch(df: DataFrame, fn: Callable[[DataFrame, int], None]):
    """Runs fn on every micro-batch of a stream, until all input that is there now is done."""
    query = df.writeStream.foreachBatch(fn).trigger(availableNow=True).start()
    query.awaitTermination()
    return query


def stream_to_files(df: DataFrame, path: str) -> DataFrame:
    """A stream's whole output, appended to Parquet files with a checkpoint, so that it can be begun again where it stopped."""
    query = df.writeStream.format("parquet").option("path", f"{path}/out").option("checkpointLocation", f"{path}/state").outputMode("append").trigger(availableNow=True).start()
    query.awaitTermination()
    return df.sparkSession.read.schema(df.schema).parquet(f"{path}/out")


def _batches(df: DataFrame, path: str, mode: str) -> None:
    def one(batch: DataFrame, n: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/out/batch={n:09d}")

    query = df.writeStream.foreachBatch(one).option("checkpointLocation", f"{path}/state").outputMode(mode).trigger(availableNow=True).start()
    query.awaitTermination()


def _numbered(df: DataFrame, path: str) -> DataFrame:
    return df.sparkSession.read.schema(T.StructType([*df.schema.fields, T.StructField("batch", T.IntegerType())])).parquet(f"{path}/out")


def all_batches(df: DataFrame, path: str) -> DataFrame:
    """The rows that each batch of an updating stream puts out, with the batch's number; a repeated batch replaces itself."""
    _batches(df, path, "update")
    return _numbered(df, path)


def last_batch(df: DataFrame, path: str) -> DataFrame:
    """The last whole result of a stream in complete mode."""
    _batches(df, path, "complete")
    rows = _numbered(df, path)
    return rows.join(rows.agg(F.max("batch").alias("batch")).hint("broadcast"), "batch").drop("batch")
