"""Sessions, presets, and names for SQL users."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")

#: settings by use; `large` is for thousands of cores and about 100 TB
PRESETS = {
    "test": {"spark.sql.shuffle.partitions": "8", "spark.ui.enabled": "false", "spark.sql.session.timeZone": "UTC"},
    "bench": {"spark.sql.shuffle.partitions": "16", "spark.ui.enabled": "false", "spark.sql.session.timeZone": "UTC", "spark.driver.memory": "16g", "spark.sql.adaptive.coalescePartitions.enabled": "false"},
    "large": {
        "spark.sql.session.timeZone": "UTC", "spark.sql.shuffle.partitions": "100000", "spark.sql.files.maxPartitionBytes": "1g", "spark.speculation": "true",
        "spark.shuffle.push.enabled": "true", "spark.reducer.maxReqsInFlight": "64", "spark.reducer.maxBlocksInFlightPerAddress": "16", "spark.sql.adaptive.enabled": "true",
    },
}


def build_session(preset: str = "test", master: str = "local[*]") -> SparkSession:
    builder = SparkSession.builder.master(master).appName("sprintframe")
    for k, v in PRESETS[preset].items():
        builder = builder.config(k, v)
    return builder.getOrCreate()


def register_tables(spark: SparkSession, sf_dir: str, names: tuple[str, ...] = TABLES) -> None:
    """Temporary views of the given tables."""
    for name in names:
        spark.read.parquet(f"{sf_dir}/{name}.parquet").createOrReplaceTempView(name)


def preload(df: DataFrame) -> DataFrame:
    """df held in memory from now on, as the workloads assume of their input."""
    from pyspark import StorageLevel

    df = df.persist(StorageLevel.MEMORY_AND_DISK)
    df.count()
    return df
