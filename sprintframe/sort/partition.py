"""From pivots to splitters: in one place, or level by level.

Hierarchical partitioning sorts pivots with a smaller instance of the same
method.  Groups of `factor` homes give their pivots to one sorter; each sorter
samples its sorted pivots, those samples are partitioned in turn (in one place at
the last level), and the resulting cuts deal all pivots to sorters by range.
With every range a sorter sends goes the weight it has below it; the sum over
senders is the rank at which a range begins, so each sorter picks its splitters
alone.  The splitters are exactly those of the flat method.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import sampling, splitters


#: pivots that a central plan may bring to the driver
CENTRAL_LIMIT = 200_000


@dataclass(frozen=True)
class PartitionPlan:
    """How a sort finds its splitters.

    rule: "weighted" or "counted"; oversample: s, pivots a home as a multiple of
    the number of servers; per_home: pivots a home, in place of s; factor: r;
    levels: 1 is central, "auto" until one server can collect, "measured" central
    while the pivots are few enough for the driver (that is the faster way on this
    engine, whose every level costs several jobs), else two; endpoints, placement,
    weights: see sampling.
    """

    rule: str = "weighted"
    oversample: int = 1
    factor: int = 10
    levels: int | str = 2
    endpoints: str = "counted"
    placement: str = "group_end"
    weights: str = "half"
    per_home: int | None = None

    def __post_init__(self) -> None:
        if self.rule not in splitters.RULES:
            raise ValueError(f"rule {self.rule!r}")
        if self.oversample < 1 or self.factor < 2:
            raise ValueError("oversample must be 1 or more, factor 2 or more")
        if self.levels not in ("auto", "measured") and int(self.levels) < 1:
            raise ValueError("levels must be 1 or more, auto or measured")
        if self.endpoints not in ("counted", "added") or self.weights not in ("half", "rows"):
            raise ValueError("endpoints: counted or added; weights: half or rows")

    def pivots(self, df: DataFrame, servers: int) -> DataFrame:
        p = self.per_home or max(2, self.oversample * servers)
        if self.rule == "counted":
            return sampling.regular_pivots(df, p, self.placement)
        return sampling.weighted_pivots(df, p, self.endpoints, self.weights)

    def central(self, servers: int) -> bool:
        """Whether one place sorts all pivots."""
        return self.depth(servers) == 1 or servers <= self.factor

    def depth(self, servers: int) -> int | str:
        """Levels for so many servers."""
        if self.levels == "measured":
            return 1 if self.pivot_count(servers) <= CENTRAL_LIMIT else 2
        return self.levels

    def pivot_count(self, servers: int) -> int:
        return servers * ((self.per_home or max(2, self.oversample * servers)) + (self.endpoints == "added"))

    def splitters(self, df: DataFrame, servers: int) -> DataFrame:
        pivots = self.pivots(df, servers)
        return hierarchical(pivots, servers, self.factor, self.depth(servers), self.rule)


def flat(pivots: DataFrame, servers: int, rule: str = "weighted") -> DataFrame:
    """(idx, key, rid) with all pivots sorted in one task: the central coordinator.

    Pivots alone meet there, by the running sum's own exchange; what they are
    drawn from stays where it is.
    """
    return splitters.RULES[rule](splitters.ranked_by(pivots, rule), servers)


def by_sorter(pivots: DataFrame, factor: int) -> DataFrame:
    return pivots.withColumn("sorter", F.expr(f"cast(home div {factor} as int)"))


def level_pivots(pivots: DataFrame, factor: int, servers: int, rule: str) -> DataFrame:
    """Each sorter's sample of its pivots, as many as there are sorters, as pivots of a smaller instance."""
    sorters = -(-servers // factor)
    mine = by_sorter(pivots, factor).select("sorter", "key", F.struct("rid", "home", "j").alias("rid"))
    p = max(2, sorters)
    made = sampling.regular_pivots(mine, p, by="sorter") if rule == "counted" else sampling.weighted_pivots(mine, p, by="sorter")
    return made.withColumnRenamed("sorter", "home")


def dealt(pivots: DataFrame, cuts: DataFrame, factor: int) -> DataFrame:
    """Pivots with sorter and dest, the range they are sent to; cuts: (idx, key, rid struct)."""
    array = cuts.agg(F.array_sort(F.collect_list(F.struct("key", "rid"))).alias("_cuts"))
    mine = F.struct(F.col("key"), F.struct("rid", "home", "j").alias("rid"))
    below = F.size(F.filter("_cuts", lambda c: c <= mine))
    # fewer cuts than sorters, so one small array goes to all tasks
    return by_sorter(pivots, factor).join(F.broadcast(array)).withColumn("dest", below).drop("_cuts")


def local_ranks(sent: DataFrame) -> DataFrame:
    """(from_sorter, to_sorter, n, w2_before): what each sorter sends where, and the weight of its pivots below that range."""
    sums = sent.groupBy(F.col("sorter").alias("from_sorter"), F.col("dest").alias("to_sorter")).agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("w2").cast("long")).alias("w2"))
    dests = sent.select(F.col("dest").alias("to_sorter")).distinct()
    every = sums.select("from_sorter").distinct().join(dests).join(sums, ["from_sorter", "to_sorter"], "left")
    before = Window.partitionBy("from_sorter").orderBy("to_sorter").rowsBetween(Window.unboundedPreceding, -1)
    run = lambda c: F.coalesce(F.sum(c).over(before), F.lit(0).cast("long"))
    return every.select("from_sorter", "to_sorter", F.coalesce("n", F.lit(0).cast("long")).alias("n"), run("w2").alias("w2_before"), run("n").alias("n_before"))


def global_ranks(ranks: DataFrame) -> DataFrame:
    """(to_sorter, rank, n_rank): weight and number of all pivots below a range."""
    return ranks.groupBy("to_sorter").agg(F.sum("w2_before").alias("rank"), F.sum("n_before").alias("n_rank"))


def range_ranks(sent: DataFrame, rule: str) -> DataFrame:
    """(dest, rank, _total): what lies below each range, and in all.

    The sums of local ranks, without telling senders apart: each task sends one
    sum a range, and their prefix sums run over one row a range.
    """
    sums = sent.groupBy("dest").agg(F.sum(splitters.weight(rule)).alias("_sum"))
    before = Window.orderBy("dest").rowsBetween(Window.unboundedPreceding, -1)
    return sums.select("dest", F.coalesce(F.sum("_sum").over(before), F.lit(0).cast("long")).alias("rank"), F.sum("_sum").over(Window.partitionBy()).alias("_total"))


def hierarchical(pivots: DataFrame, servers: int, factor: int = 10, levels: int | str = 2, rule: str = "weighted") -> DataFrame:
    """(idx, key, rid): the flat method's splitters, found over `levels` levels."""
    deep = 99 if levels == "auto" else int(levels)
    if deep == 1 or servers <= factor:
        return flat(pivots, servers, rule)
    sorters = -(-servers // factor)
    cuts = hierarchical(level_pivots(pivots, factor, servers, rule), sorters, factor, deep - 1, rule)
    sent = dealt(pivots, cuts, factor)
    placed = sent.join(F.broadcast(range_ranks(sent, rule)), "dest")
    return splitters.RULES[rule](splitters.ranked_by(placed, rule, ("dest",), F.col("rank"), F.col("_total")), servers)
