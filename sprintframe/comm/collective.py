"""Group communication as schedules: (round, src, dst, items, bytes), one row a message.

Servers are 0..M-1 and the root is 0.  Everything is generated from number
ranges, so schedules for thousands of servers are ordinary DataFrames.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

COLUMNS = "round int, src int, dst int, items long, bytes long"


def _out(df: DataFrame, item_bytes: int) -> DataFrame:
    return df.select(F.col("round").cast("int").alias("round"), F.col("src").cast("int").alias("src"), F.col("dst").cast("int").alias("dst"), F.col("items").cast("long").alias("items"), (F.col("items") * item_bytes).cast("long").alias("bytes"))


def _rounds(servers: int, k: int) -> int:
    n, out = 1, 0
    while n < servers:
        n, out = n * k, out + 1
    return out


def broadcast(spark: SparkSession, servers: int, variant: str = "knomial", k: int = 2, item_bytes: int = 1, params: tuple[float, float] = (2.5, 0.625)) -> DataFrame:
    """One item from the root to all: "direct", "knomial" (holders multiply by k a round) or "tuned" (to latency and message cost)."""
    if variant == "direct":
        return _out(spark.range(1, servers).select(F.lit(1).alias("round"), F.lit(0).alias("src"), F.col("id").alias("dst"), F.lit(1).alias("items")), item_bytes)
    if variant == "knomial":
        # server d first holds the item in the round in which k**round passes d; it comes from d without its leading base-k digit
        spans = F.array(*[F.lit(k**i) for i in range(_rounds(servers, k) + 1)])
        level = F.size(F.filter(spans, lambda s: s <= F.col("id")))
        base = F.element_at(spans, level)
        return _out(spark.range(1, servers).select(level.alias("round"), (F.col("id") % base).alias("src"), F.col("id").alias("dst"), F.lit(1).alias("items")), item_bytes)
    if variant == "tuned":
        return spark.createDataFrame([(r, s, d, 1, item_bytes) for r, s, d in tuned_tree(servers, *params)], COLUMNS)
    raise ValueError(f"variant {variant!r}")


def tuned_tree(servers: int, latency_us: float, per_msg_us: float) -> list[tuple[int, int, int]]:
    """(order of sending, src, dst): each next server is served by whoever can deliver earliest."""
    import heapq

    free, out = [(0.0, 0)], []  # when a holder can send next
    for d in range(1, servers):
        t, s = heapq.heappop(free)
        out.append((round(1 + t / per_msg_us) if per_msg_us else d, s, d))
        heapq.heappush(free, (t + per_msg_us, s))
        heapq.heappush(free, (t + per_msg_us + latency_us, d))
    return out


def gather(spark: SparkSession, servers: int, variant: str = "knomial", k: int = 6, item_bytes: int = 1, combine: str | None = None, bound: int = 1) -> DataFrame:
    """One item of each server to the root; combine "sum" merges to at most `bound` items, "topk" keeps `bound`."""
    if variant == "direct":
        return _out(spark.range(1, servers).select(F.lit(1).alias("round"), F.col("id").alias("src"), F.lit(0).alias("dst"), F.lit(1).alias("items")), item_bytes)
    if variant != "knomial":
        raise ValueError(f"variant {variant!r}")
    # a broadcast tree backwards: server d sends after its subtree has arrived, in round R - (its level) + 1, to d without its leading digit
    deep = _rounds(servers, k)
    spans = F.array(*[F.lit(k**i) for i in range(deep + 1)])
    level = F.size(F.filter(spans, lambda s: s <= F.col("id")))
    step = F.element_at(spans, level)
    # d's subtree: d + m * k**level, all m, below M
    below = spark.range(1, servers).select(F.col("id"), level.alias("level"), step.alias("step")).withColumn("next", F.col("step") * k)
    sizes = below.withColumn("items", F.ceil((F.lit(servers) - F.col("id")) / F.col("next")))
    items = F.col("items") if combine is None else F.least(F.col("items"), F.lit(bound))
    return _out(sizes.select((F.lit(deep + 1) - F.col("level")).alias("round"), F.col("id").alias("src"), (F.col("id") % F.col("step")).alias("dst"), items.alias("items")), item_bytes)


def allgather(spark: SparkSession, servers: int, variant: str = "hypercube", item_bytes: int = 1) -> DataFrame:
    """Everyone gets everyone's item: "direct", or "hypercube" (sets double along each dimension).

    Servers beyond the largest power of two hand their item to a partner first
    and get everything from it last.
    """
    ids = spark.range(servers)
    if variant == "direct":
        return _out(ids.select(F.col("id").alias("src"), F.explode(F.sequence(F.lit(1), F.lit(max(1, servers - 1)))).alias("step")).where(F.lit(servers > 1)).select(F.lit(1).alias("round"), "src", ((F.col("src") + F.col("step")) % servers).alias("dst"), F.lit(1).alias("items")), item_bytes)
    if variant != "hypercube":
        raise ValueError(f"variant {variant!r}")
    dims = servers.bit_length() - 1
    core = 1 << dims
    extra = servers - core
    first = int(extra > 0)
    # what a core server holds before dimension d: the core servers that share its bits from d on, and the extras of those
    out = []
    if extra:
        out.append(spark.range(core, servers).select(F.lit(1).alias("round"), F.col("id").alias("src"), (F.col("id") - core).alias("dst"), F.lit(1).alias("items")))
        out.append(spark.range(core, servers).select(F.lit(dims + 2).alias("round"), (F.col("id") - core).alias("src"), F.col("id").alias("dst"), F.lit(servers - 1).alias("items")))
    if dims:
        d = F.explode(F.sequence(F.lit(0), F.lit(dims - 1)))
        step = spark.range(core).select(F.col("id").alias("src"), d.alias("d")).withColumn("span", F.pow(F.lit(2.0), F.col("d")).cast("long"))
        block = F.col("src") - F.col("src") % F.col("span")
        held = F.col("span") + F.greatest(F.lit(0).cast("long"), F.least(F.lit(extra).cast("long") - block, F.col("span")))
        out.append(step.select((F.col("d") + 1 + first).alias("round"), "src", F.col("src").bitwiseXOR(F.col("span")).alias("dst"), held.alias("items")))
    if not out:
        return spark.createDataFrame([], COLUMNS)
    df = out[0]
    for x in out[1:]:
        df = df.unionByName(x)
    return _out(df, item_bytes)


def _pairs(spark: SparkSession, servers: int) -> DataFrame:
    steps = F.explode(F.sequence(F.lit(1), F.lit(servers - 1))) if servers > 1 else F.explode(F.array().cast("array<int>"))
    return spark.range(servers).select(F.col("id").alias("src"), steps.alias("step"))


def shuffle(spark: SparkSession, servers: int, variant: str = "random", item_bytes: int = 100, items: int = 1, chunk_bytes: int = 40_000, seed: int = 0) -> DataFrame:
    """Every server has `items` items for every other.

    "inorder": targets by id; "lockstep": step i to (n + i) mod M; "random":
    chunks of at most chunk_bytes in an order drawn from hashes, one outstanding
    message for a pair; "mesh": rows, then columns of a square grid.
    """
    pairs = _pairs(spark, servers)
    if variant == "inorder":
        dst = F.col("step") - F.when(F.col("step") <= F.col("src"), 1).otherwise(0)
        return _out(pairs.select(F.col("step").alias("round"), "src", dst.alias("dst"), F.lit(items).alias("items")), item_bytes)
    if variant == "lockstep":
        return _out(pairs.select(F.col("step").alias("round"), "src", ((F.col("src") + F.col("step")) % servers).alias("dst"), F.lit(items).alias("items")), item_bytes)
    if variant == "random":
        per = max(1, chunk_bytes // item_bytes)
        chunks = -(-items // per)
        sent = pairs.withColumn("dst", (F.col("src") + F.col("step")) % servers).withColumn("chunk", F.explode(F.sequence(F.lit(0), F.lit(chunks - 1))))
        draw = F.md5(F.concat_ws(",", F.col("src").cast("string"), F.col("dst").cast("string"), F.col("chunk").cast("string"), F.lit(str(seed))))
        mine = F.row_number().over(Window.partitionBy("src").orderBy(draw, "dst", "chunk"))
        return _out(sent.select(mine.alias("round"), "src", "dst", F.least(F.lit(per), F.lit(items) - F.col("chunk") * per).alias("items")), item_bytes)
    if variant == "mesh":
        return loaded_shuffle(pairs.select("src", ((F.col("src") + F.col("step")) % servers).alias("dst"), F.lit(items).alias("items")), servers, variant, item_bytes)
    raise ValueError(f"variant {variant!r}")


def loaded_shuffle(load: DataFrame, servers: int, variant: str = "mesh", item_bytes: int = 100) -> DataFrame:
    """A shuffle of what servers really have for each other, "lockstep" or "mesh"; load: (src, dst, items)."""
    pairs = load.where("src <> dst and items > 0")
    if variant == "lockstep":
        return _out(pairs.select(F.pmod(F.col("dst") - F.col("src"), F.lit(servers)).alias("round"), "src", "dst", "items"), item_bytes)
    if variant != "mesh":
        raise ValueError(f"variant {variant!r}")
    side = math.isqrt(servers - 1) + 1 if servers > 1 else 1
    src, dst = F.col("src"), F.col("dst")
    row = lambda x: F.floor(x / side).cast("long")
    stop = row(src) * side + dst % side
    both = pairs.withColumn("stop", F.when(stop < servers, stop).otherwise(stop - side))
    out = both.where("stop <> src").select(F.lit(1).alias("round"), "src", F.col("stop").alias("dst"), "items").unionByName(both.where("stop <> dst").select(F.lit(2).alias("round"), F.col("stop").alias("src"), "dst", "items"))
    return _out(out.groupBy("round", "src", "dst").agg(F.sum("items").alias("items")), item_bytes)


def splitter_dissemination(spark: SparkSession, servers: int, factor: int, variant: str = "two_step", item_bytes: int = 1) -> DataFrame:
    """Splitters from the sorters to all: "two_step" (all-gather among sorters, then each tells its group) or "direct"."""
    sorters = -(-servers // factor)
    if variant == "direct":
        told = spark.range(sorters).select(F.col("id").alias("s"), F.explode(F.sequence(F.lit(0), F.lit(servers - 1))).alias("dst"))
        return _out(told.where(F.col("dst") != F.col("s") * factor).select(F.lit(1).alias("round"), (F.col("s") * factor).alias("src"), "dst", F.lit(1).alias("items")), item_bytes)
    if variant != "two_step":
        raise ValueError(f"variant {variant!r}")
    swap = allgather(spark, sorters, "hypercube", item_bytes)
    swap = swap.select("round", (F.col("src") * factor).alias("src"), (F.col("dst") * factor).alias("dst"), "items", "bytes")
    rounds = 0 if sorters == 1 else (sorters.bit_length() - 1) + 2 * (sorters & (sorters - 1) != 0)
    members = spark.range(servers).where(F.col("id") % factor != 0)
    tell = _out(members.select(F.lit(rounds + 1).alias("round"), (F.col("id") - F.col("id") % factor).alias("src"), F.col("id").alias("dst"), F.lit(sorters).alias("items")), item_bytes)
    return swap.unionByName(tell)


def hypercube_origins(servers: int, message: Column | None = None) -> Column:
    """The servers whose items a message of the "hypercube" all-gather holds; message: struct of round, src and dst, the columns by default."""
    message = F.struct("round", "src", "dst") if message is None else message
    dims = servers.bit_length() - 1
    core = 1 << dims
    first = int(servers > core)
    every = F.sequence(F.lit(0), F.lit(servers - 1))
    span = F.pow(F.lit(2.0), message["round"] - 1 - first).cast("int")
    block = message["src"] - message["src"] % span
    # the core servers of a block, and the extras that handed their items to one of them
    inside = F.filter(every, lambda o: (o % core >= block) & (o % core < block + span))
    if not first:
        return inside
    return F.when(message["round"] == 1, F.array(message["src"].cast("int"))).when(message["round"] == dims + 2, F.filter(every, lambda o: o != message["dst"])).otherwise(inside)


def dissemination_origins(servers: int, factor: int, variant: str = "two_step") -> Column:
    """The sorters (0, 1, ...) whose splitters a message of splitter_dissemination holds."""
    sorters = -(-servers // factor)
    own = F.floor(F.col("src") / factor).cast("int")
    if variant == "direct":
        return F.array(own)
    rounds = 0 if sorters == 1 else (sorters.bit_length() - 1) + 2 * (sorters & (sorters - 1) != 0)
    every = F.sequence(F.lit(0), F.lit(sorters - 1))
    swap = hypercube_origins(sorters, F.struct("round", own.alias("src"), F.floor(F.col("dst") / factor).cast("int").alias("dst")))
    return F.when(F.col("round") > rounds, every).otherwise(swap)


def holdings(df: DataFrame, key: Column, size: Column, server: str = "home") -> DataFrame:
    """(server, items, bytes, low, high): what each server holds of df, and the smallest and largest key of it."""
    return df.groupBy(F.col(server).alias("server")).agg(F.count(F.lit(1)).alias("items"), F.sum(size.cast("long")).alias("bytes"), F.min(key).alias("low"), F.max(key).alias("high"))


def carried(schedule: DataFrame, origins: Column, held: DataFrame) -> DataFrame:
    """A schedule's messages with what they carry of given holdings; origins: array of the servers whose items a message holds."""
    each = schedule.select("round", "src", "dst", F.explode(origins).alias("server"))
    none = F.lit(0).cast("long")
    return each.join(F.broadcast(held), "server", "left").groupBy("round", "src", "dst").agg(F.coalesce(F.sum("items"), none).alias("items"), F.coalesce(F.sum("bytes"), none).alias("bytes"), F.min("low").alias("low"), F.max("high").alias("high"))
