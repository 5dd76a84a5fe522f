"""The four-phase sort: local order, boundaries, one shuffle, rearrangement."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import exchange, localsort, partition, splitters
from .partition import PartitionPlan, hierarchical

#: splitters up to which an expression tree is compiled
TREE_LIMIT = 1000
#: how splitters are found where nothing else is said
DEFAULT = PartitionPlan(levels="measured")


def boundaries(df: DataFrame, servers: int, plan: PartitionPlan) -> list[tuple]:
    """The M - 1 splitters; found from keys alone, before records move.

    A central plan sorts its pivots on the driver, up to partition.CENTRAL_LIMIT of them;
    other plans read their pivots several times, so those are kept meanwhile.
    """
    if servers < 2:
        return []
    pivots = plan.pivots(df.select("key", "rid", "home"), servers)
    if plan.central(servers) and plan.pivot_count(servers) <= partition.CENTRAL_LIMIT:
        return splitters.picked_centrally(pivots, servers, plan.rule)
    pivots = pivots.persist()
    try:
        return splitters.collected(hierarchical(pivots, servers, plan.factor, plan.depth(servers), plan.rule))
    finally:
        pivots.unpersist()


def bucketed(df: DataFrame, servers: int, plan: PartitionPlan = DEFAULT, ties: str = "split", cuts: list[tuple] | None = None) -> DataFrame:
    """df with its bucket, before any record moves."""
    cuts = boundaries(df, servers, plan) if cuts is None else cuts
    method = "tree" if len(cuts) <= TREE_LIMIT else "search"
    return splitters.assign(df, cuts, method, ties)


def positions(df: DataFrame, put: DataFrame | None = None, local: str | None = None) -> DataFrame:
    """Adds pos, a record's place in the whole order from 0: counts of buckets, their prefix sums, and a place in the bucket.

    put: the same records before they moved, to be counted there; local: a column
    that holds the place in the bucket already.
    """
    counts = (df if put is None else put).groupBy("bucket").count()
    before = Window.orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    # one row a bucket
    offsets = counts.select("bucket", F.coalesce(F.sum("count").over(before), F.lit(0)).alias("_offset"))
    place = F.row_number().over(Window.partitionBy("bucket").orderBy("key", "rid")) - 1 if local is None else F.col(local)
    return df.withColumn("_local", place).join(F.broadcast(offsets), "bucket").withColumn("pos", F.col("_offset") + F.col("_local")).drop("_offset", "_local", *([local] if local else []))


def sort(df: DataFrame, servers: int, plan: PartitionPlan = DEFAULT, ties: str = "split", presort: bool = False, mode: str = "together") -> DataFrame:
    """Records in `servers` partitions: all of one before all of the next, each in order; adds bucket.

    presort sorts each home first, as the method does; the exchange does not use
    those runs, so it only pays when homes are sorted for the pivots anyway.
    """
    start = localsort.sort_home(df, servers) if presort else df
    moved = exchange.by_bucket(bucketed(start, servers, plan, ties), servers)
    return localsort.rearrange(moved, mode)


def sorted_positions(df: DataFrame, servers: int, plan: PartitionPlan = DEFAULT, ties: str = "split", mode: str = "together") -> DataFrame:
    """As sort, with pos; buckets are counted before their records move, so each moves once."""
    put = bucketed(df, servers, plan, ties)
    moved = exchange.by_bucket(put, servers)
    if mode == "together":
        return positions(moved, put)
    return positions(localsort.rearrange(moved, mode, place="_place"), put, "_place")


def range_partition(df: DataFrame, keys: str, rid: str, servers: int, plan: PartitionPlan = DEFAULT) -> DataFrame:
    """df with rows of equal keys together in balanced ranges, for grouping by ranges instead of hashes."""
    records = df.withColumnsRenamed({c: f"_own_{c}" for c in ("key", "rid", "home") if c in df.columns})
    mine = lambda c: F.col(f"_own_{c}" if c in ("key", "rid", "home") and c in df.columns else c)
    records = records.withColumns({"key": mine(keys), "rid": mine(rid), "home": F.pmod(mine(rid), F.lit(servers)).cast("int")})
    out = bucketed(records, servers, plan, "keep_together").drop("key", "rid", "home")
    return out.withColumnsRenamed({f"_own_{c}": c for c in ("key", "rid", "home") if c in df.columns})
