"""Reading the given tables, streams of them, and made-up records."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import TABLES
from ..sort.records import bell_key, md5_key

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def table(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def catalog(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(table_name, n) of all tables, from metadata alone."""
    out = None
    for name in TABLES:
        one = table(spark, sf_dir, name).agg(F.count(F.lit(1)).alias("n")).select(F.lit(name).alias("table_name"), "n")
        out = one if out is None else out.unionByName(one)
    return out


def read(spark: SparkSession, fmt: str, path: str, schema: str, **options: str) -> DataFrame:
    """A file source with a stated schema; nothing is inferred."""
    return spark.read.format(fmt).schema(schema).options(**options).load(path)


def lines(df: DataFrame, column: str) -> DataFrame:
    """Every row once for each line of a text column, as `line`."""
    return df.withColumn("line", F.explode(F.split(F.col(column), "\n")))


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """events as a stream of files, with a time that can carry a watermark (the session's zone is taken as UTC)."""
    return spark.readStream.schema(EVENTS).option("pathGlobFilter", "events.parquet").parquet(sf_dir).withColumn("ts", F.col("ts").cast("timestamp"))


def rate_stream(spark: SparkSession, rows_per_second: int, servers: int) -> DataFrame:
    """An endless stream of made-up records, for trying sinks and budgets."""
    source = spark.readStream.format("rate").option("rowsPerSecond", rows_per_second).load()
    return source.select(md5_key(F.col("value")).alias("key"), F.col("value").alias("rid"), (F.col("value") % servers).cast("int").alias("home"))


def records(spark: SparkSession, n: int, servers: int, dist: str = "uniform", seed: int = 0) -> DataFrame:
    """n sort records: 10 characters of key, 90 of value, rid, home."""
    salted = F.concat(F.lit(f"{seed}:"), F.col("id").cast("string"))
    key = md5_key(salted) if dist == "uniform" else bell_key(salted)
    return spark.range(n).select(key.alias("key"), F.rpad(F.sha2(salted, 256), 90, ".").alias("val"), F.col("id").alias("rid"), (F.col("id") % servers).cast("int").alias("home"))
