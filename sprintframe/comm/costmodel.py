"""What schedules and sorts cost, in microseconds, messages and bytes."""

from __future__ import annotations

from dataclasses import dataclass
from math import ceil, log, log2

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Link:
    """One-way latency, cost of sending or receiving a message, and bytes per microsecond."""

    latency_us: float = 2.5
    per_msg_us: float = 0.625
    bytes_per_us: float = 3125.0


def schedule_cost(schedule: DataFrame) -> DataFrame:
    """One row: messages, rounds, bytes, and the most messages one server sends or receives."""
    sent = schedule.groupBy(F.col("src").alias("server")).agg(F.count(F.lit(1)).alias("out"))
    got = schedule.groupBy(F.col("dst").alias("server")).agg(F.count(F.lit(1)).alias("in"))
    total = schedule.agg(F.count(F.lit(1)).alias("messages"), F.countDistinct("round").alias("rounds"), F.coalesce(F.sum("bytes"), F.lit(0)).alias("bytes"))
    return total.join(sent.agg(F.coalesce(F.max("out"), F.lit(0)).alias("max_out"))).join(got.agg(F.coalesce(F.max("in"), F.lit(0)).alias("max_in")))


def conflicts(schedule: DataFrame) -> DataFrame:
    """(round, dst, senders): targets that more than one server sends to in a round."""
    return schedule.groupBy("round", "dst").agg(F.count(F.lit(1)).alias("senders")).where("senders > 1")


def link_load(schedule: DataFrame, paths: int) -> DataFrame:
    """(path, messages, bytes) if a pair of servers always takes the path that its hash names."""
    path = F.conv(F.substring(F.md5(F.concat_ws(",", F.col("src").cast("string"), F.col("dst").cast("string"))), 1, 8), 16, 10).cast("long") % paths
    return schedule.groupBy(path.alias("path")).agg(F.count(F.lit(1)).alias("messages"), F.sum("bytes").alias("bytes"))


def completion(schedule: DataFrame, link: Link = Link()) -> DataFrame:
    """(us): rounds one after the other, each as slow as its slowest server plus the latency."""
    ends = schedule.select("round", F.col("src").alias("server"), F.col("bytes").alias("out"), F.lit(0).cast("long").alias("in")).unionByName(
        schedule.select("round", F.col("dst").alias("server"), F.lit(0).cast("long").alias("out"), F.col("bytes").alias("in"))
    )
    each = ends.groupBy("round", "server").agg(F.count(F.lit(1)).alias("msgs"), F.sum("out").alias("out"), F.sum("in").alias("in"))
    busy = F.col("msgs") * link.per_msg_us + F.greatest("out", "in") / link.bytes_per_us
    slowest = each.groupBy("round").agg((F.max(busy) + link.latency_us).alias("us"))
    return slowest.agg(F.coalesce(F.sum("us"), F.lit(0.0)).alias("us"))


def refinement_delay(servers: int, iterations: int, latency_us: float = 2.5) -> float:
    """Message delays of iterative refinement: a broadcast and a gather tree each time."""
    return iterations * 2 * ceil(log2(max(2, servers))) * latency_us


def ideal_sort(per_server: float, record_bytes: float = 100.0, link_bytes_per_us: float = 3125.0, local_per_ms: float = 36_656.0, rearrange_us: float = 0.0) -> dict[str, float]:
    """A sort without partitioning cost whose shuffle fills the link: its three terms and throughput per server."""
    local = per_server / local_per_ms * 1000
    wire = per_server * record_bytes / link_bytes_per_us
    total = local + wire + rearrange_us
    return {"local_us": local, "wire_us": wire, "rearrange_us": rearrange_us, "total_us": total, "per_ms": per_server / total * 1000}


def excess_model(servers: int, pivots: int, rule: str) -> float:
    """Expected excess of the largest bucket: bias M / 2p of the counted rule; spread of two weighted splitters."""
    if rule == "counted":
        return servers / (2 * pivots)
    return (servers / 12) ** 0.5 / pivots * 2**0.5 * (2 * max(1.0, log(servers))) ** 0.5


#: What one server can do in one millisecond (fixed values).
CAPACITY = [("keys_sorted_8_cores", 40_000), ("bytes_copied", 5_000_000), ("bytes_on_40_gbps_link", 5_000_000), ("serial_calls", 300), ("messages_low", 2_000), ("messages_high", 5_000), ("serial_cache_misses", 10_000)]


def capacity(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(CAPACITY, "resource string, per_ms long")


def needs(parts: DataFrame) -> DataFrame:
    """(resource, needed): what the busiest server needs of each resource to hand over its records; parts: (src, dst, items, bytes), records by home and target."""
    zero = F.lit(0).cast("long")
    each = parts.groupBy("src").agg(F.sum("items").alias("items"), F.sum("bytes").alias("bytes"), F.count_if(F.col("src") != F.col("dst")).alias("messages"))
    most = each.agg(*[F.coalesce(F.max(c), zero).alias(c) for c in ("items", "bytes", "messages")], F.count(F.lit(1)).alias("servers"))
    use = {"keys_sorted_8_cores": "items", "bytes_copied": "bytes", "bytes_on_40_gbps_link": "bytes", "serial_calls": "messages", "messages_low": "messages", "messages_high": "messages", "serial_cache_misses": "items", "servers_of_central_partitioning": "servers"}
    return most.select(F.inline(F.array(*[F.struct(F.lit(r).alias("resource"), F.col(c).alias("needed")) for r, c in use.items()])))


def most_servers_central(budget_ms: float = 1.0, oversample: int = 1) -> int:
    """Servers whose pivots (s M squared) one server can sort within the budget."""
    return int((CAPACITY[0][1] * budget_ms / oversample) ** 0.5)


def cluster(machines: int, servers_per_machine: int, link_gbps: float = 100.0, msgs_per_s: float = 1.6e6) -> dict[str, float]:
    """Servers, message throughput and share of the machine's link for each choice of servers on a machine."""
    n = machines * servers_per_machine
    return {"servers": n, "messages_per_s": n * msgs_per_s, "gbps_per_server": link_gbps / servers_per_machine, "pairs": n * (n - 1)}
