"""Sorts and partitioners that the splitter sort is compared with."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import localsort
from .partition import PartitionPlan
from .splitters import assign

def histogram_splitters(df: DataFrame, key: str, servers: int, tol: float = 0.05, max_iter: int = 40, probes: int | str = 1) -> tuple[list[int], list[dict]]:
    """Integer splitters refined until each splitter's rank is within tol of an even share, and a log of rounds.

    Each round broadcasts candidate keys, counts records per gap in one pass, and
    narrows every splitter's bracket.  probes: candidates a splitter and round, or
    "growing" (doubling each round).  Only counts of candidates reach the driver.
    """
    low, high, total = df.agg(F.min(key), F.max(key), F.count(key)).first()
    if not total or servers < 2:
        return [], []
    want = [i * total / servers for i in range(1, servers)]
    bracket = [(low, high + 1)] * (servers - 1)
    best = [(abs(want[i]), low, 0) for i in range(servers - 1)]
    log = []
    for n in range(1, max_iter + 1):
        q = 2 ** (n - 1) if probes == "growing" else int(probes)
        cand = sorted({a + (b - a) * (k + 1) // (q + 1) for (a, b) in bracket for k in range(q)})
        gap = df.where(F.col(key).isNotNull()).withColumnsRenamed({key: "key"}).withColumn("rid", F.lit(0))
        counts = {r.bucket: r["count"] for r in assign(gap, [(c, 0) for c in cand], "tree" if len(cand) <= 300 else "search").groupBy("bucket").count().collect()}
        below, run = [], 0
        for k in range(len(cand)):
            run += counts.get(k, 0)
            below.append(run)  # records with key below candidate k
        for i in range(servers - 1):
            a, b = bracket[i]
            for c, m in zip(cand, below, strict=True):
                if abs(m - want[i]) < best[i][0]:
                    best[i] = (abs(m - want[i]), c, m)
                if m <= want[i]:
                    a = max(a, c)
                else:
                    b = min(b, c)
            bracket[i] = (a, max(b, a + 1))
        dev = max(b[0] for b in best) / (total / servers)
        log.append({"iteration": n, "probes": len(cand), "max_dev": dev})
        if dev <= tol:
            break
    return [b[1] for b in best], log


def merge_sort(df: DataFrame, servers: int, fanin: int = 2) -> DataFrame:
    """Runs merged over several exchanges: in each pass groups of fanin runs become one, split by key into as many.

    Homes are sorted first; then every record moves once a pass, ceil(log_fanin M)
    times in all, and the runs that meet are merged.  servers must be a power of
    fanin.
    """
    n, passes = servers, 0
    while n > 1:
        if n % fanin:
            raise ValueError("servers must be a power of fanin")
        n, passes = n // fanin, passes + 1
    out = local_only(df.withColumn("_run", F.col("home")), servers)
    for level in range(1, passes + 1):
        width = fanin**level
        cuts = PartitionPlan(levels=1).splitters(df.select("key", "rid", "home"), width)
        rows = sorted(cuts.collect(), key=lambda r: r.idx)
        out = assign(out, [(r.key, r.rid) for r in rows], "tree", into="_part")
        out = out.withColumn("_run", F.expr(f"cast(_run div {width} * {width} + _part as int)")).repartitionById(servers, "_run")
        out = localsort.merge_runs(out, ("_run", "key", "rid"))
    return out.withColumn("bucket", F.col("_run")).drop("_run", "_part")


def local_only(df: DataFrame, servers: int) -> DataFrame:
    """Every home sorts what it has; no exchange between homes."""
    return df.repartitionById(servers, "home").sortWithinPartitions("home", "key", "rid")


def global_one(df: DataFrame) -> DataFrame:
    """One server sorts everything."""
    return df.coalesce(1).sortWithinPartitions("key", "rid")


def platform_range_sort(df: DataFrame, servers: int) -> DataFrame:
    """The engine's own range sort, from a random sample."""
    return df.repartitionByRange(servers, "key", "rid").sortWithinPartitions("key", "rid")


#: Records per ms and core of two published external sorters, and what one core and record means there (fixed values).
PUBLISHED_PER_CORE = [("disk_to_disk_adjusted", 1977.0, 8, 2.9), ("in_memory_cluster", 707.0, 2, 2.9)]


def published(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(PUBLISHED_PER_CORE, "sorter string, records_per_ms_core double, smt int, ghz double")
