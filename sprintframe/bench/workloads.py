"""Experiment workloads: budgets, phases, curves, grids, efficiency, and the splitter simulation.

Every timed workload returns rows of a measurement log (see measures.RUNS) or a
measure over one; times are wall-clock microseconds of a whole job, so a phase's
time includes the engine's own cost of starting it.
"""

from __future__ import annotations

import time
from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import measures
from ..catalogue import Catalogue, Tables
from ..comm import collective, costmodel
from ..plans import methods
from ..plans import queries as reference
from ..sort import baselines, exchange, records, splitters, splittersort
from ..sort.partition import PartitionPlan, hierarchical
from ..sources import sinks, tables

C = Catalogue()
Row = tuple[str, str, int, int, int, int, str, float]


def timed(fn: Callable[[], object]) -> float:
    start = time.perf_counter()
    fn()
    return (time.perf_counter() - start) * 1e6


def log(spark: SparkSession, rows: list[Row]) -> DataFrame:
    return spark.createDataFrame(rows, measures.RUNS)


def sort_input(spark: SparkSession, sf_dir: str, servers: int, share: float = 1.0) -> DataFrame:
    """Records of orders, or a share of them drawn by hash, held in memory."""
    df = methods.orders(spark, sf_dir, servers, val=True)
    if share < 1:
        df = df.where(F.pmod(F.xxhash64("rid"), F.lit(1 << 20)) < int(share * (1 << 20)))
    return df.persist()


def levelled(df: DataFrame, m: int) -> DataFrame:
    """The two-level sort that the workloads time."""
    return splittersort.sort(df, m, PartitionPlan(factor=max(2, round(m**0.5))))


def _sort_runs(spark: SparkSession, sf_dir: str, servers: list[int], shares: list[float], runs: int, variants: dict[str, Callable[[DataFrame, int], DataFrame]]) -> DataFrame:
    rows: list[Row] = []
    for m in servers:
        for share in shares:
            df = sort_input(spark, sf_dir, m, share)
            n = df.count() // m
            for name, make in variants.items():
                for run in range(runs):
                    rows.append(("sort", name, m, n, run, 0, "total", timed(lambda make=make, df=df, m=m: sinks.noop(make(df, m)))))
            df.unpersist()
    return log(spark, rows)


def sort_budget(spark: SparkSession, sf_dir: str, servers: list[int], shares: list[float], runs: int, budgets: list[float] = (1e6, 1e7)) -> DataFrame:
    """(workload, budget, records, servers): the largest sort within each budget, of growing shares of the table up to all of it; null where none fits."""
    times = measures.median_time(_sort_runs(spark, sf_dir, servers, shares, runs, {"two_level": levelled, "central": lambda df, m: splittersort.sort(df, m, PartitionPlan(levels=1))}))
    return every_budget(measures.best_under_budget(times, list(budgets)), ["sort"], list(budgets))


def every_budget(best: DataFrame, workloads: list[str], budgets: list[float]) -> DataFrame:
    """A row for each workload and budget, with null records where nothing fits."""
    asked = best.sparkSession.createDataFrame([(w, float(b)) for w in workloads for b in budgets], "workload string, budget double")
    return asked.join(best, ["workload", "budget"], "left")


def made_up(spark: SparkSession, name: str, n: int, servers: int) -> tuple[list[DataFrame], Callable[..., DataFrame]]:
    """Inputs of about n rows in all and the workload on them: "sort" (100-byte records, central splitters), "q1" (5 groups), "q2" (1 000 keys, top 10), "q3" (4 repositories an author, 3 languages a repository)."""
    if name == "sort":
        return [tables.records(spark, n, servers).repartition(servers)], lambda df: splittersort.sort(df, servers, PartitionPlan(levels=1))
    ids = spark.range(n, numPartitions=servers)
    if name == "q1":
        return [ids.select((F.col("id") % 5).alias("k"), (F.col("id") % 1000).alias("v"))], lambda df: reference.grouped_total(df, "k", F.col("v"))
    if name == "q2":
        return [ids.select((F.hash("id") % 1000).alias("k"))], lambda df: reference.topk_frequency(df, F.col("k"))
    if name == "q3":
        half = max(1, n // 2)
        given = spark.range(half, numPartitions=servers).select(F.array(*[F.pmod(F.xxhash64("id", F.lit(i)), F.lit(half)) for i in range(4)]).alias("repo_ids"), F.struct((F.col("id") % max(1, half // 10)).alias("name")).alias("author"))
        langs = spark.range(half, numPartitions=servers).select(F.col("id").alias("repo_id"), F.array(*[F.struct(F.concat(F.lit("l"), F.pmod(F.xxhash64("id", F.lit(i)), F.lit(40)).cast("string")).alias("name"), (F.col("id") % 1000).alias("bytes")) for i in range(3)]).alias("langs"))
        return [given, langs], lambda a, b: reference.nested_join_top(a, b)
    raise ValueError(f"workload {name!r}")


def generated_budgets(spark: SparkSession, first: dict[str, int], servers: int, budgets: list[float] = (1e6, 1e7), kept: tuple[str, ...] = ("sort", "q3")) -> DataFrame:
    """(workload, budget, records, servers): the largest made-up input of each workload within each budget.

    Sizes double from `first` until one exceeds the largest budget, after one run
    that does not count.  Inputs of the workloads in `kept` are held in memory, as
    the published runs do; the others are made while they are read.
    """
    rows: list[Row] = []
    for name, n in first.items():
        warm = True
        while True:
            inputs, make = made_up(spark, name, n, servers)
            if name in kept:
                inputs = [df.persist() for df in inputs]
                for df in inputs:
                    df.count()
            us = timed(lambda make=make, inputs=inputs: sinks.noop(make(*inputs)))
            if name in kept:
                for df in inputs:
                    df.unpersist(True)
            if warm:
                warm = False
                continue
            rows.append((name, "generated", servers, n // servers, 0, 0, "total", us))
            if us > max(budgets):
                break
            n *= 2
    return every_budget(measures.best_under_budget(measures.median_time(log(spark, rows)), list(budgets)), list(first), list(budgets))


def sort_curve(spark: SparkSession, sf_dir: str, servers: list[int], shares: list[float], runs: int) -> DataFrame:
    """The log of sorts over servers and shares of the table."""
    return _sort_runs(spark, sf_dir, servers, shares, runs, {"two_level": levelled})


def sort_phases(spark: SparkSession, sf_dir: str, servers: list[int], runs: int) -> DataFrame:
    """The log of the phases of sorting the whole table, each run to its end before the next begins."""
    rows: list[Row] = []
    for m in servers:
        plan = PartitionPlan(factor=4)
        df = sort_input(spark, sf_dir, m)
        per_server = df.count() // m
        for run in range(runs):
            cuts: list[tuple] = []
            t = {"local_sort": timed(lambda df=df, m=m: sinks.noop(df.select("key", "rid", "home").repartitionById(m, "home").sortWithinPartitions("home", "key", "rid")))}
            pivots = plan.pivots(df.select("key", "rid", "home"), m).persist()
            pivots.count()
            t["pivot_shuffle"] = timed(lambda p=pivots, m=m: sinks.noop(p.repartitionById(-(-m // 4), F.expr("cast(home div 4 as int)"))))
            t["partitioning"] = timed(lambda df=df, m=m, cuts=cuts, plan=plan: cuts.extend(splittersort.boundaries(df, m, plan)))
            put = splitters.assign(df, cuts)
            t["record_shuffle"] = timed(lambda put=put, m=m: sinks.noop(exchange.by_bucket(put, m)))
            whole = timed(lambda put=put, m=m: sinks.noop(exchange.by_bucket(put, m).sortWithinPartitions("bucket", "key", "rid")))
            t["rearrangement"] = max(1.0, whole - t["record_shuffle"])
            t["total"] = t["local_sort"] + t["partitioning"] + whole
            rows += [("sort", "two_level", m, per_server, run, 0, k, v) for k, v in t.items()]
            pivots.unpersist()
        df.unpersist()
    return log(spark, rows)


def partition_curve(spark: SparkSession, sf_dir: str, servers: list[int], runs: int, factor: int = 10) -> DataFrame:
    """The log of partitioning alone over one, two and three levels; pivots come from lineitem's prices."""
    rows: list[Row] = []
    line = Tables(spark, sf_dir).lineitem
    for m in servers:
        rid = F.xxhash64("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber")
        df = records.prepare(line, records.md5_key(rid), rid, m).persist()
        n = df.count() // m
        for name, plan in (("one_level", PartitionPlan(levels=1)), ("two_level", PartitionPlan(factor=factor)), ("three_level", PartitionPlan(factor=max(2, factor // 3), levels=3))):
            pivots = plan.pivots(df, m).persist()
            pivots.count()
            for run in range(runs):
                us = timed(lambda p=pivots, m=m, plan=plan: splitters.collected(hierarchical(p, m, plan.factor, plan.levels, plan.rule)))
                rows.append(("partition", name, m, n, run, 0, "total", us))
            pivots.unpersist()
        df.unpersist()
    return log(spark, rows)


def query_curve(spark: SparkSession, sf_dir: str, shares: list[float], runs: int) -> DataFrame:
    """The log of the three queries over growing shares of their input."""
    t = Tables(spark, sf_dir)
    cents = F.round(F.col("value") * 100).cast("long")
    rows: list[Row] = []
    m = spark.sparkContext.defaultParallelism
    for share in shares:
        cut = int(share * 1000)
        events = t.events.where(F.col("event_id") % 1000 < cut).persist()
        n = events.count() // m
        given, langs = methods.q3_inputs(spark, sf_dir, low=True)
        given = given.where(F.pmod(F.xxhash64("author"), F.lit(1000)) < cut).persist()
        langs = langs.persist()
        k = (given.count() + langs.count()) // m
        makers = {
            "q1": (n, lambda e=events: reference.grouped_total(e, "event_type", cents)),
            "q2": (n, lambda e=events: reference.topk_frequency(e, F.col("user_id"))),
            "q3": (k, lambda g=given, x=langs: reference.nested_join_top(g, x)),
        }
        for name, (size, make) in makers.items():
            rows += [(name, "spark", m, size, run, 0, "total", timed(lambda make=make: sinks.noop(make()))) for run in range(runs)]
        for df in (events, given, langs):
            df.unpersist()
    return log(spark, rows)


def scaling(times: DataFrame, budgets: list[float]) -> DataFrame:
    """Normalised records, servers and records a server over budgets, of a log."""
    return measures.scaling_curves(measures.best_under_budget(measures.median_time(times), budgets))


def shuffle_grid(spark: SparkSession, servers: list[int], message_bytes: list[int], runs: int) -> DataFrame:
    """(servers, message_bytes, variant, us, model_us, rows_moved): a shuffle in which every server sends so many bytes to every other, at once and over a mesh, run and modelled."""
    out = []
    for m in servers:
        for b in message_bytes:
            per = max(1, b // 100)
            df = spark.range(m * m * per, numPartitions=m).select(F.expr(f"cast(id % {m} as int)").alias("bucket"), F.rpad(F.col("id").cast("string"), 100, ".").alias("val")).persist()
            df.count()
            for variant, move, times in (("lockstep", exchange.by_bucket, 1), ("mesh", exchange.mesh, 2)):
                us = float(np.median([timed(lambda df=df, m=m, move=move: sinks.noop(move(df, m))) for _ in range(runs)]))
                model = costmodel.completion(collective.shuffle(spark, m, variant, 100, per)).first()[0]
                out.append((m, b, variant, us, float(model), times * m * m * per))
            df.unpersist()
    return spark.createDataFrame(out, "servers int, message_bytes int, variant string, us double, model_us double, rows_moved long")


def modelled_partitioning(spark: SparkSession, servers: list[int], factor: int = 10) -> DataFrame:
    """(servers, central_us, two_level_us, speedup): time to sort pivots by the published rate of one server, levels one after the other, with a gather and a broadcast of serial messages at each."""
    load = lambda levels, name: measures.pivot_load(spark, servers, 1, factor, levels).groupBy("servers").agg((F.sum("per_sorter") * 1000 / costmodel.CAPACITY[0][1]).alias(name))
    both = load(1, "central_us").join(load(2, "two_level_us"), "servers")
    link = costmodel.Link()
    # a central sorter receives one message a server, a sorter of two levels `factor`, then one a sorter
    both = both.withColumn("central_us", F.col("central_us") + F.col("servers") * link.per_msg_us).withColumn("two_level_us", F.col("two_level_us") + (factor + F.ceil(F.col("servers") / factor)) * link.per_msg_us + 2 * link.latency_us)
    return both.withColumn("speedup", F.col("central_us") / F.col("two_level_us"))


def efficiency(spark: SparkSession, sf_dir: str, servers: list[int], runs: int) -> DataFrame:
    """Throughput of sorts of the whole table, of local sorts alone and of an idealised sort; shares against local sorts.

    The idealised sort (variant "ideal") has no partitioning: local sorts as they
    were timed here, and an exchange that fills a published link.
    """
    variants = {"two_level": levelled, "central": lambda df, m: splittersort.sort(df, m, PartitionPlan(levels=1)), "local_only": baselines.local_only, "platform": baselines.platform_range_sort}
    times = measures.median_time(_sort_runs(spark, sf_dir, servers, [1.0], runs, variants))
    wire = F.col("rows_per_server") * F.lit(costmodel.ideal_sort(1.0)["wire_us"])
    ideal = times.where("variant = 'local_only'").withColumns({"variant": F.lit("ideal"), "us": F.col("us") + wire})
    return measures.efficiency(times.unionByName(ideal))


def per_core(spark: SparkSession, sf_dir: str, servers: int, runs: int) -> DataFrame:
    """(sorter, records_per_ms_core): this sort of the whole table on this machine's cores beside two published sorters."""
    times = measures.median_time(_sort_runs(spark, sf_dir, [servers], [1.0], runs, {"two_level": levelled}))
    cores = spark.sparkContext.defaultParallelism
    own = times.select(F.lit("splitter_sort_here").alias("sorter"), (F.col("servers") * F.col("rows_per_server") / (F.col("us") / 1000) / cores).alias("records_per_ms_core"))
    return own.unionByName(baselines.published(spark).select("sorter", "records_per_ms_core"))


def balance_of(keys: np.ndarray | list[np.ndarray], per_home: int, rule: str, whole: np.ndarray | None = None) -> float:
    """Excess of the largest bucket of one simulated partitioning; keys: one sorted row a server, a list of such where servers hold unequally many; whole: all of them in order."""
    groups = [keys] if isinstance(keys, np.ndarray) else keys
    servers, size = sum(g.shape[0] for g in groups), sum(g.size for g in groups)
    groups = [g for g in groups if g.size]
    drawn = []
    for g in groups:
        n = g.shape[1]
        at = -(-np.arange(1, per_home + 1) * n // per_home) - 1 if rule == "counted" else np.arange(per_home) * (n - 1) // (per_home - 1)
        drawn.append(g[:, at].ravel())
    weight = np.ones(per_home) if rule == "counted" else np.where((np.arange(per_home) == 0) | (np.arange(per_home) == per_home - 1), 1, 2)
    pivots = np.concatenate(drawn)
    order = np.argsort(pivots, kind="stable")
    upto = np.cumsum(np.tile(weight, len(pivots) // per_home)[order])
    i = np.arange(1, servers)
    pick = i * len(pivots) // servers - 1 if rule == "counted" else np.searchsorted(upto * servers, i * upto[-1])
    cuts = pivots[order][pick]
    ends = np.r_[0, np.searchsorted(np.sort(np.concatenate([g.ravel() for g in groups])) if whole is None else whole, cuts), size]
    return float(np.diff(ends).max() * servers / size - 1)


def splitter_balance(spark: SparkSession, servers: int = 120, per_server: int = 7000, pivots: list[int] = (120, 240, 360, 480, 600), runs: int = 1000, seed: int = 0) -> DataFrame:
    """(dist, rule, p, p50, p90): excess over seeded runs, uniform and bell-shaped keys; one group a run, in parallel."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        n = int(pdf["id"].iloc[0])
        rng = np.random.default_rng([seed, n])
        out = []
        for dist in ("uniform", "bell"):
            keys = np.sort(rng.random((servers, per_server)) if dist == "uniform" else rng.standard_normal((servers, per_server)), axis=1)
            whole = np.sort(keys, axis=None)  # once for all rules
            out += [(dist, rule, p, n, balance_of(keys, p, rule, whole)) for p in pivots for rule in ("counted", "weighted")]
        return pd.DataFrame(out, columns=["dist", "rule", "p", "run", "excess"])

    sim = spark.range(runs).groupBy("id").applyInPandas(run, "dist string, rule string, p int, run int, excess double")
    return measures.excess_quantiles(sim, ["dist", "rule", "p"])


def drawn(ids: np.ndarray, salt: int) -> np.ndarray:
    """A uniform number in (0, 1) for each id, another one for every salt."""
    h = ids.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + np.uint64((salt + 1) * 0xD1342543DE82EF95 % (1 << 64))
    for shift in (32, 29):
        h = (h ^ (h >> np.uint64(shift))) * np.uint64(0xBF58476D1CE4E5B9)
    return ((h ^ (h >> np.uint64(32))) >> np.uint64(12)).astype(float) / (1 << 52) + 2.0**-53


def table_runs(ids: DataFrame, servers: int = 120, per_server: int = 7000, pivots: list[int] = (120, 240, 360, 480, 600), runs: int = 1000, seed: int = 0) -> DataFrame:
    """(dist, rule, p, run, n, excess): simulated partitionings of a table's rows; ids: (rid).

    The rows are dealt into blocks of `per_server` a server at least, as many as
    there are, and runs over blocks, one a block at least, so that all rows take
    part.  A run deals its block over the servers and draws a key for each row from
    its rid.  Where blocks are few, their runs are spread over tasks.
    """
    spark = ids.sparkSession
    blocks = max(1, ids.count() // (servers * per_server))
    runs = max(runs, blocks)
    spread = min(runs // blocks, max(1, -(-2 * spark.sparkContext.defaultParallelism // blocks)))

    def simulate(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        frames = list(frames)
        if not frames or not sum(map(len, frames)):
            return
        part = int(next(f for f in frames if len(f))["part"].iloc[0])
        rid = np.sort(np.concatenate([f["rid"].to_numpy() for f in frames]))
        more = len(rid) % servers
        out = []
        for run in range(part // spread + part % spread * blocks, runs, blocks * spread):
            salt = 3 * (seed * runs + run)
            for dist in ("uniform", "bell"):
                keys = drawn(rid, salt) if dist == "uniform" else np.sqrt(-2 * np.log(drawn(rid, salt + 1))) * np.cos(2 * np.pi * drawn(rid, salt + 2))
                # the first servers hold one row more
                held = [np.sort(np.stack([keys[s::servers] for s in some]), axis=1) for some in (range(more), range(more, servers)) if some]
                whole = np.sort(keys)
                out += [(dist, rule, p, run, len(rid), balance_of(held, p, rule, whole)) for p in pivots for rule in ("counted", "weighted")]
        yield pd.DataFrame(out, columns=["dist", "rule", "p", "run", "n", "excess"])

    # part: a block, and which of its runs
    block = F.pmod(F.xxhash64("rid"), F.lit(blocks))
    dealt = ids.where("rid is not null").select("rid", F.explode(F.sequence(block * spread, block * spread + (spread - 1)).cast("array<int>")).alias("part"))
    return dealt.repartitionById(blocks * spread, "part").mapInPandas(simulate, "dist string, rule string, p int, run int, n long, excess double")


def mesh(spark: SparkSession, servers: list[int], items: int = 10, load: Callable[[int], DataFrame] | None = None) -> DataFrame:
    """(servers, variant, messages, max_out, bytes, us): direct and mesh shuffle of the same records, `items` a pair or those of load(servers): (src, dst, items)."""
    out = None
    for m in servers:
        given = load(m) if load else None
        for variant in ("lockstep", "mesh"):
            s = collective.shuffle(spark, m, variant, 100, items) if given is None else collective.loaded_shuffle(given, m, variant)
            row = costmodel.schedule_cost(s).join(costmodel.completion(s)).select(F.lit(m).alias("servers"), F.lit(variant).alias("variant"), "messages", "max_out", "bytes", F.round("us", 3).alias("us"))
            out = row if out is None else out.unionByName(row)
    return out


def strong_scaling(spark: SparkSession, sf_dir: str, servers: list[int], runs: int) -> DataFrame:
    """(workload, servers, efficiency): grouped total over a fixed table dealt over more and more partitions."""
    cents = F.round(F.col("value") * 100).cast("long")
    rows: list[Row] = []
    for m in servers:
        df = Tables(spark, sf_dir).events.repartition(m).persist()
        n = df.count() // m
        rows += [("q1", "spark", m, n, run, 0, "total", timed(lambda df=df: sinks.noop(reference.grouped_total(df, "event_type", cents)))) for run in range(runs)]
        df.unpersist()
    return measures.strong_scaling(measures.median_time(log(spark, rows)))


@C.add("balance_table7")
def _(spark, d):
    ids = Tables(spark, d).orders.select(F.col("o_orderkey").alias("rid"))
    q = measures.excess_quantiles(table_runs(ids), ["dist", "rule", "p"])
    return q.select("dist", "rule", "p", F.round("p50", 4).alias("p50"), F.round("p90", 4).alias("p90"))


#: shares of a table in sweeps over sizes; the last is all of it
SHARES = [0.25, 0.5, 1.0]


@C.add("bench_sort_budget")
def _(spark, d):
    return sort_budget(spark, d, [4, 8, 16], SHARES, 1)


@C.add("bench_generated_budgets")
def _(spark, d):
    return generated_budgets(spark, {"sort": 125_000, "q1": 32_000_000, "q2": 32_000_000, "q3": 50_000}, spark.sparkContext.defaultParallelism, [0.5e6, 1e6])


@C.add("bench_sort_phases")
def _(spark, d):
    return measures.phase_breakdown(sort_phases(spark, d, [8, 16], 1))


@C.add("bench_sort_curve")
def _(spark, d):
    return measures.overhead_fit(measures.median_time(sort_curve(spark, d, [4, 8, 16], SHARES, 1)))


@C.add("bench_partition_curve")
def _(spark, d):
    return measures.median_time(partition_curve(spark, d, [20, 40, 64], 1))


PIVOTS = "(VALUES (20), (60), (120), (200), (280)) t(m)"


@C.add(
    "partition_crossover",
    f"SELECT m AS servers, round(c, 4) AS central_us, round(t, 4) AS two_level_us, round(c / t, 4) AS speedup FROM (SELECT m, m * m / 40.0::DOUBLE + m * 0.625::DOUBLE AS c, (m * m + q - 1) // q / 40.0::DOUBLE + q * q / 40.0::DOUBLE + (10 + q) * 0.625::DOUBLE + 5 AS t FROM (SELECT m, (m + 9) // 10 AS q FROM {PIVOTS}))",
)
def _(spark, d):
    df = modelled_partitioning(spark, [20, 60, 120, 200, 280])
    return df.select("servers", *[F.round(c, 4).alias(c) for c in ("central_us", "two_level_us", "speedup")])


@C.add("bench_query_curve")
def _(spark, d):
    return measures.median_time(query_curve(spark, d, SHARES, 1))


@C.add("bench_scaling")
def _(spark, d):
    return scaling(sort_curve(spark, d, [4, 8], SHARES, 1), [1e6, 2e6, 1e7])


@C.add("bench_shuffle_grid")
def _(spark, d):
    return shuffle_grid(spark, [4, 8, 16], [1000, 10_000], 1)


@C.add("bench_efficiency")
def _(spark, d):
    return efficiency(spark, d, [8, 16], 1)


@C.add("bench_per_core")
def _(spark, d):
    return per_core(spark, d, 16, 1)


def _mesh_sql() -> str:
    out = []
    for m, side in ((16, 4), (64, 8)):
        pairs = f"SELECT src, dst, items, src // {side} * {side} + dst % {side} AS stop FROM ({methods.sql_parts(m)}) WHERE src <> dst"
        mesh_rows = f"SELECT round, src, dst, sum(items) AS items FROM (SELECT 1 AS round, src, stop AS dst, items FROM ({pairs}) WHERE stop <> src UNION ALL SELECT 2, stop, dst, items FROM ({pairs}) WHERE stop <> dst) GROUP BY ALL"
        for variant, rows in (("lockstep", pairs), ("mesh", mesh_rows)):
            out.append(f"SELECT {m} AS servers, '{variant}' AS variant, CAST(coalesce(sum(n), 0) AS BIGINT) AS messages, coalesce(max(n), 0) AS max_out, CAST(coalesce(sum(items), 0) * 100 AS BIGINT) AS bytes FROM (SELECT src, count(*) AS n, sum(items) AS items FROM ({rows}) GROUP BY src)")
    return " UNION ALL ".join(out)


@C.add("bench_mesh", _mesh_sql())
def _(spark, d):
    # a row for each pair of servers, which every measure reads
    return mesh(spark, [16, 64], load=lambda m: methods.parts_of(spark, d, m).coalesce(1).persist()).drop("us")


@C.add("bench_strong_scaling")
def _(spark, d):
    return strong_scaling(spark, d, [4, 8, 16, 32], 1)
