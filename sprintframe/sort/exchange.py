"""Ways to move records between servers."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def by_bucket(df: DataFrame, servers: int, bucket: str = "bucket") -> DataFrame:
    """One partition for each bucket, every record moved once."""
    return df.repartitionById(servers, F.col(bucket).cast("int"))


def by_hash(df: DataFrame, keys: list[str], servers: int | None = None) -> DataFrame:
    """Equal keys in one partition; without a number the session's, which adaptive execution may lower."""
    return df.repartition(servers, *keys) if servers else df.repartition(*keys)


def mesh_size(servers: int) -> int:
    """Columns of the grid: the square root, rounded up; the last row may be ragged."""
    return math.isqrt(servers - 1) + 1 if servers > 1 else 1


def mesh(df: DataFrame, servers: int, bucket: str = "bucket") -> DataFrame:
    """The same result as by_bucket over two exchanges on a grid: to the bucket's column, then to its row.

    Each task then talks to about sqrt(M) others instead of M, at twice the bytes.
    """
    side = mesh_size(servers)
    here = F.spark_partition_id()
    # first stop: a server in the sender's row and the bucket's column; in a ragged last row, the full row above
    row = F.expr(f"cast(_from div {side} as int)")
    stop = row * side + F.col(bucket) % side
    stop = F.when(stop < servers, stop).otherwise(F.greatest(stop - side, F.lit(0)))
    out = df.withColumn("_from", F.pmod(here, F.lit(servers))).withColumn("_stop", stop.cast("int"))
    out = out.repartitionById(servers, F.col("_stop"))
    # reading the partition number between the exchanges keeps the optimizer from merging them
    out = out.withColumn("_at", F.spark_partition_id()).where("_at >= 0")
    return out.drop("_from", "_stop", "_at").repartitionById(servers, F.col(bucket).cast("int"))


def salted(left: DataFrame, right: DataFrame, on: str, salts: int, spread: str, how: str = "inner") -> DataFrame:
    """Equi join in which each key of left is dealt over `salts` parts by the column spread, and right is repeated for each."""
    a = left.withColumn("_salt", F.pmod(F.xxhash64(spread), F.lit(salts)).cast("int"))
    b = right.withColumn("_salt", F.explode(F.array(*[F.lit(i) for i in range(salts)])))
    return a.join(b, [on, "_salt"], how).drop("_salt")
