"""Pivots: regular samples of each home's sorted records.

A home of n records gives p pivots by position alone, so the position filter is
integer arithmetic on (row number, n); a home with fewer records than pivots
repeats some.  Columns: home, j (1-based number of the pivot in its home), key,
rid, w2 (weight in halves).
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def _ranked(df: DataFrame, by: str, order: list[str]) -> DataFrame:
    rows = Window.partitionBy(by)
    return df.withColumns({"_pos": F.row_number().over(rows.orderBy(*order)).cast("long"), "_n": F.count(F.lit(1)).over(rows)})


def _times(df: DataFrame, first: Column, last: Column, name: str = "j") -> DataFrame:
    """Each row once for every number from first to last; rows with none go before anything is generated."""
    return df.withColumns({"_a": first, "_b": last}).where("_a <= _b").withColumn(name, F.explode(F.sequence("_a", "_b")))


def _span(p: int, placement: str) -> tuple[Column, Column]:
    """First and last number j of the pivots that the row at _pos of _n stands for."""
    div = lambda a, b: F.expr(f"({a}) div ({b})")
    if placement == "group_end":  # j sits at ceil(j n / p)
        return div(f"(_pos - 1) * {p}", "_n") + 1, div(f"_pos * {p}", "_n")
    if placement == "group_start":  # j sits at floor((j - 1) n / p) + 1
        return div(f"(_pos - 1) * {p} + _n - 1", "_n") + 1, F.least(div(f"_pos * {p} + _n - 1", "_n"), F.lit(p).cast("long"))
    if placement == "group_mid":  # j sits at floor((2 j - 1) n / (2 p)) + 1
        return div(f"((_pos - 1) * {2 * p} + 3 * _n - 1)", "2 * _n"), F.least(div(f"(_pos * {2 * p} + 3 * _n - 1)", "2 * _n") - 1, F.lit(p).cast("long"))
    raise ValueError(f"placement {placement!r}")


def regular_pivots(df: DataFrame, per_home: int, placement: str = "group_end", by: str = "home", order: tuple[str, ...] = ("key", "rid")) -> DataFrame:
    """per_home pivots of each home at equal spacing, all of weight 1."""
    first, last = _span(per_home, placement)
    return _times(_ranked(df, by, list(order)), first, last).select(by, F.col("j").cast("int").alias("j"), "key", "rid", F.lit(2).alias("w2"))


def weighted_pivots(df: DataFrame, per_home: int, endpoints: str = "counted", weights: str = "half", by: str = "home", order: tuple[str, ...] = ("key", "rid")) -> DataFrame:
    """Pivots with a home's smallest and largest key among them, which weigh half.

    endpoints "counted": per_home pivots in all; "added": per_home groups, so one
    pivot more.  weights "half": each home weighs the same; "rows": a home weighs
    as many times as it has records, for homes of unequal size.
    """
    groups = per_home - (endpoints == "counted")
    if groups < 1:
        raise ValueError("a home needs two pivots")
    # pivot i (0 to groups) sits at 1 + i (n - 1) div groups
    span = F.greatest(F.col("_n") - 1, F.lit(1).cast("long"))
    ceil = lambda a, b: F.expr(f"({a} + {b} - 1) div ({b})")
    df = _ranked(df, by, list(order)).withColumn("_s", span)
    first = F.when(F.col("_n") == 1, F.lit(0).cast("long")).otherwise(ceil(f"(_pos - 1) * {groups}", "_s"))
    last = F.when(F.col("_n") == 1, F.lit(groups).cast("long")).otherwise(F.least(ceil(f"_pos * {groups}", "_s") - 1, F.lit(groups).cast("long")))
    out = _times(df, first, last)
    w2 = F.when((F.col("j") == 0) | (F.col("j") == groups), 1).otherwise(2)
    w2 = w2.cast("long") * F.col("_n") if weights == "rows" else w2
    return out.select(by, (F.col("j") + 1).cast("int").alias("j"), "key", "rid", w2.alias("w2"))


def sketch_pivots(df: DataFrame, per_home: int, accuracy: int = 10_000, by: str = "home") -> DataFrame:
    """Approximate pivots from a quantile sketch of a numeric key: one pass, no sort, fixed state for a home."""
    shares = [(i + 1) / per_home for i in range(per_home)]
    found = df.groupBy(by).agg(F.percentile_approx("key", shares, accuracy).alias("keys"))
    return found.select(by, F.posexplode("keys").alias("j", "key")).select(by, (F.col("j") + 1).alias("j"), "key", F.lit(0).cast("long").alias("rid"), F.lit(2).alias("w2"))
