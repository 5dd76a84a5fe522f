"""Roles of servers: who collects whose pivots at each level."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def levels(servers: int, factor: int) -> int:
    """Levels until one server collects everything."""
    n, out = servers, 1
    while n > factor:
        n, out = -(-n // factor), out + 1
    return out


def roles(spark: SparkSession, servers: int, factor: int, depth: int) -> DataFrame:
    """(level, id, leader): at level l, server i follows i - i mod factor**l."""
    level = F.explode(F.sequence(F.lit(1), F.lit(depth)))
    span = F.pow(F.lit(float(factor)), F.col("level")).cast("long")
    return spark.range(servers).select("id", level.alias("level")).select("level", "id", (F.col("id") - F.col("id") % span).alias("leader"))
