"""Grouped total, top-k by frequency, nested join: three queries of growing communication."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..sort import exchange
from ..sort.partition import PartitionPlan
from ..sort.splittersort import range_partition


def tree_sum(partials: DataFrame, key: str, total: str, servers: int, fanin: int = 6) -> DataFrame:
    """Partial sums (server, key, total) merged up a tree: each level sends at most one row per key and server."""
    n = servers
    while n > 1:
        partials = partials.withColumn("server", F.expr(f"cast(server div {fanin} as int)")).groupBy("server", key).agg(F.sum(total).alias(total))
        n = -(-n // fanin)
    return partials.select(key, total)


def grouped_total(df: DataFrame, key: str, value: Column, plan: str = "spark", servers: int = 36) -> DataFrame:
    """(key, total); rows never move, only partial sums do.  plan "spark" or "tree" (fan-in 6)."""
    if plan == "spark":
        return df.groupBy(F.col(key).alias("key")).agg(F.sum(value).alias("total"))
    parts = df.withColumn("server", F.pmod(F.spark_partition_id(), F.lit(servers))).groupBy("server", F.col(key).alias("key")).agg(F.sum(value).alias("total"))
    return tree_sum(parts, "key", "total", servers)


def default_servers(df: DataFrame) -> int:
    """The session's number of shuffle partitions."""
    return int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))


def topk_frequency(df: DataFrame, key: Column, k: int = 10, plan: str = "hash", servers: int | None = None) -> DataFrame:
    """(key, n): the k most frequent keys, ties to the smaller key, null last of equals; null is a key.

    plan "hash": counts by hash partition, then bounded lists; "gather_all": whole
    partial tables go up a tree to one server; "range": keys in balanced ranges.
    """
    keyed, servers = df.select(key.alias("key")), servers or default_servers(df)
    if plan == "hash":
        counts = keyed.groupBy("key").agg(F.count(F.lit(1)).alias("n"))
    elif plan == "gather_all":
        parts = keyed.withColumn("server", F.pmod(F.spark_partition_id(), F.lit(servers))).groupBy("server", "key").agg(F.count(F.lit(1)).alias("n"))
        counts = tree_sum(parts, "key", "n", servers)
    elif plan == "range":
        # one row a key and task first, so that a hot key does not fill a range
        parts = keyed.groupBy("key", F.spark_partition_id().alias("part")).agg(F.count(F.lit(1)).alias("n"))
        ranged = range_partition(parts.withColumn("_rid", F.col("part").cast("long")), "key", "_rid", servers, PartitionPlan(levels=1))
        counts = exchange.by_bucket(ranged, servers).groupBy("bucket", "key").agg(F.sum("n").alias("n")).select("key", "n")
    else:
        raise ValueError(f"plan {plan!r}")
    return counts.orderBy(F.desc("n"), F.asc_nulls_last("key")).limit(k)


def nested_join_top(contributions: DataFrame, inventories: DataFrame, k: int = 100, plan: str = "hash", servers: int | None = None, salts: int = 8) -> DataFrame:
    """(lang, author, total_bytes): bytes of each language over the repositories an author gave to, the k largest.

    contributions: repo_ids (array), author (struct with name); inventories:
    repo_id, langs (array of name, bytes).  An author counts once per repository;
    null authors form a group.  plan "hash": both sides meet by repository;
    "range": by balanced ranges of repositories; "preagg": bytes are summed per
    repository and language before the join; "salted": each repository's
    contributions are dealt over parts, and its languages repeated for each, so
    that one that many gave to does not fill a task.  servers: ranges, or hash
    partitions in place of the session's number.
    """
    given = contributions.select(F.explode(F.array_distinct("repo_ids")).alias("repo"), F.col("author.name").alias("author"))
    langs = inventories.select(F.col("repo_id").alias("repo"), F.inline("langs")).select("repo", F.col("name").alias("lang"), "bytes")
    if plan == "preagg":
        # both sides are dealt by repository once; sums, the distinct and the join need no other exchange
        authors = exchange.by_hash(given, ["repo"], servers).distinct()
        joined = authors.join(exchange.by_hash(langs, ["repo"], servers).groupBy("repo", "lang").agg(F.sum("bytes").alias("bytes")), "repo")
    elif plan == "range":
        servers = servers or default_servers(given)
        rows = given.withColumn("_rid", F.xxhash64("repo", "author"))
        a = exchange.by_bucket(range_partition(rows, "repo", "_rid", servers, PartitionPlan(levels=1)), servers)
        bounds = a.groupBy("bucket").agg(F.min("repo").alias("lo"), F.max("repo").alias("hi"))  # one row a server
        b = langs.join(F.broadcast(bounds), (F.col("repo") >= F.col("lo")) & (F.col("repo") <= F.col("hi"))).drop("lo", "hi")
        joined = a.select("bucket", "repo", "author").distinct().join(exchange.by_bucket(b, servers), ["bucket", "repo"])
    elif plan == "hash":
        # hash of the repository alone also serves the distinct, so each side moves once
        authors = exchange.by_hash(given, ["repo"], servers).distinct()
        joined = authors.join(exchange.by_hash(langs, ["repo"], servers).hint("shuffle_hash"), "repo")
    elif plan == "salted":
        joined = exchange.salted(given.distinct(), langs, "repo", salts, "author")
    else:
        raise ValueError(f"plan {plan!r}")
    totals = joined.groupBy("lang", "author").agg(F.sum("bytes").alias("total_bytes"))
    return totals.orderBy(F.desc("total_bytes"), "lang", F.asc_nulls_last("author")).limit(k).select("lang", "author", "total_bytes")
