"""Splitters out of pivots, and the bucket of a key."""

from __future__ import annotations

from bisect import bisect_left, bisect_right
from itertools import accumulate

import pandas as pd
from pyspark.sql import Column, DataFrame, Row, Window
from pyspark.sql import functions as F

ORDER = ("key", "rid", "home", "j")


def by_count(ranked: DataFrame, servers: int) -> DataFrame:
    """(idx, key, rid): of P pivots in order, those numbered i P div M for i = 1..M-1.

    ranked: pivots with `upto`, the number of pivots up to and with each, and
    `total`, their number.
    """
    # pivot number u is i P div M for the i with i P in [u M, u M + M)
    first = F.expr(f"(upto * {servers} + total - 1) div total")
    last = F.expr(f"((upto + 1) * {servers} + total - 1) div total - 1")
    return _picked(ranked, first, last, servers)


def by_weight(ranked: DataFrame, servers: int) -> DataFrame:
    """(idx, key, rid): for i = 1..M-1 the first pivot up to which the weight reaches i W / M.

    ranked: pivots with `upto`, the weight up to and with each, and `total`.
    """
    first = F.expr(f"((upto - w2) * {servers}) div total + 1")
    last = F.expr(f"(upto * {servers}) div total")
    return _picked(ranked, first, last, servers)


def _picked(ranked: DataFrame, first: Column, last: Column, servers: int) -> DataFrame:
    some = ranked.withColumns({"_a": F.greatest(first, F.lit(1).cast("long")), "_b": F.least(last, F.lit(servers - 1).cast("long"))}).where("_a <= _b")
    return some.select(F.explode(F.sequence("_a", "_b")).alias("idx"), "key", "rid").withColumn("idx", F.col("idx").cast("int"))


RULES = {"counted": by_count, "weighted": by_weight}


def weight(rule: str) -> Column:
    """What a pivot counts under a rule."""
    return F.lit(1).cast("long") if rule == "counted" else F.col("w2").cast("long")


def ranked_by(pivots: DataFrame, rule: str, part: tuple[str, ...] = (), offset: Column | None = None, total: Column | None = None) -> DataFrame:
    """Pivots with upto and total under a rule; part: columns within which to run, offset: what lies before."""
    run = F.sum(weight(rule)).over(Window.partitionBy(*part).orderBy(*ORDER).rowsBetween(Window.unboundedPreceding, 0))
    whole = F.sum(weight(rule)).over(Window.partitionBy()) if total is None else total
    return pivots.withColumn("upto", run if offset is None else run + offset).withColumn("total", whole)


def _low(key: object) -> tuple:
    """A sort key with the engine's order: nulls first, NaN last, structs field by field."""
    if key is None:
        return (0, 0)
    if isinstance(key, float) and key != key:
        return (2, 0)
    return (1, tuple(map(_low, key))) if isinstance(key, tuple) else (1, key)


def picked_centrally(pivots: DataFrame, servers: int, rule: str) -> list[tuple]:
    """The M - 1 splitters, with the pivots sorted on the driver; the caller bounds their number."""
    rows = sorted(pivots.select(*ORDER, "w2").collect(), key=lambda r: (_low(r.key), r.rid, _low(r.home), r.j))
    if not rows:
        return []
    if rule == "counted":
        return [(r.key, r.rid) for r in (rows[max(i * len(rows) // servers, 1) - 1] for i in range(1, servers) if i * len(rows) // servers >= 1)]
    upto = list(accumulate(r.w2 for r in rows))
    # the first pivot at which the weight reaches i W / M, in whole numbers
    return [(r.key, r.rid) for r in (rows[bisect_left(upto, -(-i * upto[-1] // servers))] for i in range(1, servers))]


def collected(splitters: DataFrame) -> list[tuple]:
    """The M - 1 splitters in order, on the driver."""
    return [(r.key, r.rid) for r in sorted(splitters.collect(), key=lambda r: r.idx)]


def _at_or_above(key: Column, rid: Column, s: tuple, together: bool) -> Column:
    if s[0] is None:  # nulls sort first
        return key.isNotNull() | F.lit(together) | (rid >= F.lit(s[1]))
    k = F.lit(s[0])
    at = key >= k if together else (key > k) | ((key == k) & (rid >= F.lit(s[1])))
    return F.coalesce(at, F.lit(False))


def _tree(key: Column, rid: Column, cuts: list[tuple], lo: int, hi: int, together: bool) -> Column:
    if lo == hi:
        return F.lit(lo)
    mid = (lo + hi) // 2
    return F.when(_at_or_above(key, rid, cuts[mid], together), _tree(key, rid, cuts, mid + 1, hi, together)).otherwise(_tree(key, rid, cuts, lo, mid, together))


def assign(df: DataFrame, cuts: list[tuple], method: str = "tree", ties: str = "split", into: str = "bucket") -> DataFrame:
    """Adds the bucket of each record: the number of splitters at or below (key, rid); null keys come first.

    method "tree": a balanced expression tree, depth log2 M, inside generated
    code; "array": bisection in an array literal, for more splitters than code
    can hold; "search": bisection in Python over Arrow batches; "runs": a sorted
    merge of records and splitters per home, for runs that are sorted anyway.
    ties "keep_together": equal keys share a bucket, whatever their rid.
    """
    together = ties == "keep_together"
    key, rid = F.col("key"), F.col("rid")
    if method == "tree":
        return df.withColumn(into, _tree(key, rid, cuts, 0, len(cuts), together))
    if method == "array":
        if not cuts:
            return df.withColumn(into, F.lit(0))
        kind = f"array<struct<key:{df.schema['key'].dataType.simpleString()},rid:bigint>>"
        array = F.array(*[F.struct(F.lit(k).alias("key"), F.lit(-(2**62) if together else r).alias("rid")) for k, r in cuts]).cast(kind)
        mine = F.struct(key.alias("key"), rid.cast("long").alias("rid"))
        mid = lambda s: F.floor((s.lo + s.hi) / 2).cast("int")
        step = lambda s, _: F.when(s.lo >= s.hi, s).when(F.get(F.col("_cuts"), mid(s)) <= mine, F.struct((mid(s) + 1).alias("lo"), s.hi.alias("hi"))).otherwise(F.struct(s.lo.alias("lo"), mid(s).alias("hi")))
        found = F.aggregate(F.sequence(F.lit(1), F.lit(len(cuts).bit_length())), F.struct(F.lit(0).alias("lo"), F.lit(len(cuts)).alias("hi")), step, lambda s: s.lo)
        return df.withColumn("_cuts", array).withColumn(into, found).drop("_cuts")
    if method == "search":
        low = lambda k: (k is not None, k) if k is not None else (False, 0)
        bounds = [(low(k), -(2**62) if together else r) for k, r in cuts]

        @F.pandas_udf("int")
        def found(k: pd.Series, r: pd.Series) -> pd.Series:
            return pd.Series([bisect_right(bounds, (low(None if pd.isna(a) else a), b)) for a, b in zip(k, r, strict=True)], dtype="int32")

        return df.withColumn(into, found(key, rid))
    if method == "runs":
        spark = df.sparkSession
        marks = spark.createDataFrame([Row(idx=i + 1, key=k, rid=-(2**62) if together else r) for i, (k, r) in enumerate(cuts)] or [Row(idx=0, key=None, rid=-(2**62))], f"idx int, key {df.schema['key'].dataType.simpleString()}, rid long")
        homes = df.select("home").distinct()
        both = df.withColumn("_mark", F.lit(0)).unionByName(marks.crossJoin(F.broadcast(homes)).select("home", "key", "rid", F.col("idx").alias("_mark")), allowMissingColumns=True)
        run = Window.partitionBy("home").orderBy("key", "rid", F.desc("_mark")).rowsBetween(Window.unboundedPreceding, 0)
        return both.withColumn(into, F.max("_mark").over(run)).where("_mark = 0").drop("_mark")
    raise ValueError(f"method {method!r}")
