"""Connected components of an edge table by alternating star operations.

Large star joins a node's larger neighbours to its smallest neighbour; small
star joins its smaller ones to the smallest.  Both keep components and shrink
depth; they are repeated until no edge changes, each round written to the shared
folder.  Nothing is gathered on the driver but a count and a checksum per round.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import forget, written


def _dealt(edges: DataFrame) -> DataFrame:
    """Edges dealt anew by both ends: nothing after a star's join relies on how it was dealt, so adaptive execution may split a large star."""
    return edges.repartition("u", "v")


def _large_star(edges: DataFrame) -> DataFrame:
    both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
    return _dealt(both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")))


def _small_star(edges: DataFrame) -> DataFrame:
    down = edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
    least = down.groupBy("u").agg(F.min("v").alias("m"))
    joined = _dealt(down.join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")))
    return joined.unionByName(least.select("u", F.col("m").alias("v")))


def components(edges: DataFrame, rounds: int = 60) -> DataFrame:
    """(node, component): the smallest node reachable, for every node of an edge; edges has long columns u, v."""
    state = written(edges.where("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct(), "edges")
    mark = None
    for _ in range(rounds):
        before, state = state, written(_small_star(_large_star(state)).where("u <> v").distinct(), "edges")
        forget(before)
        now = state.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if now == mark:
            break
        mark = now
    else:
        raise RuntimeError(f"components did not settle in {rounds} rounds")
    stars = state.select(F.col("u").alias("node"), F.col("v").alias("component"))
    return stars.unionByName(stars.select(F.col("component").alias("node"), "component").distinct())
