"""Sharding by sampled splitters (DataFrame functions only).

Law `bytes`: records are ordered by (hash of the text, doc_id, row number), a
sample drawn with probability in proportion to size gives quantile boundaries
of fine ranges, exact sizes per range are summed, and ranges that came out
overfull are subdivided before any task holds them.  A record goes to the shard
in which its first byte lies on the line of all bytes laid end to end, so shard
sizes differ by less than one record.  Records never need to fit one task by
key: equal texts spread over row numbers.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import written


def keyed(docs: DataFrame) -> DataFrame:
    """doc_id, size, text_crc32 and the order key (h, uid) of each row; texts are read once, here."""
    text = F.encode(F.coalesce(F.col("text"), F.lit("")), "UTF-8")
    slim = docs.select(
        F.col("doc_id"),
        (F.octet_length(text) + 1).cast("long").alias("size"),
        F.crc32(text).alias("text_crc32"),
        F.xxhash64(text).alias("h"),
        F.monotonically_increasing_id().alias("uid"),
    )
    # row numbers are only fixed once they are written
    return written(slim, "shard-keys")


def splitters(keys: DataFrame, ranges: int, per_range: int = 64) -> DataFrame:
    """(range, lo_h, lo_uid): quantile boundaries of a size-weighted sample of about ranges * per_range keys."""
    total = keys.agg(F.coalesce(F.sum("size"), F.lit(1)).alias("total"))
    chance = F.least(F.lit(1.0), F.lit(float(ranges * per_range)) * F.col("size") / F.col("total"))
    draw = F.pmod(F.xxhash64("h", "uid", F.lit(17)), F.lit(1 << 30)) / F.lit(float(1 << 30))
    sample = keys.join(F.broadcast(total)).where(draw < chance).select("h", "uid", (F.col("size") / chance).alias("weight"))
    # about ranges * per_range rows by construction, whatever the input's size
    upto = F.sum("weight").over(Window.orderBy("h", "uid"))
    share = F.least(F.floor(F.lit(ranges) * (upto - F.col("weight")) / F.sum("weight").over(Window.partitionBy())), F.lit(ranges - 1))
    return sample.select("h", "uid", share.cast("int").alias("range")).groupBy("range").agg(F.min(F.struct("h", "uid")).alias("lo"))


def with_range(keys: DataFrame, bounds: DataFrame) -> DataFrame:
    """Adds `range`: the number of boundaries at or below the key, found by bisection in one array."""
    array = bounds.agg(F.array_sort(F.collect_list("lo")).alias("los"))
    key = F.struct(F.col("h"), F.col("uid"))
    steps = F.sequence(F.lit(1), F.lit(20))
    # invariant: los[lo-1] <= key < los[hi]; 20 halvings cover a million boundaries
    found = F.aggregate(
        steps,
        F.struct(F.lit(0).alias("lo"), F.size("los").alias("hi")),
        lambda s, _: F.when(s.lo >= s.hi, s).otherwise(
            F.when(
                F.get(F.col("los"), ((s.lo + s.hi) / 2).cast("int")) <= key,
                F.struct((((s.lo + s.hi) / 2).cast("int") + 1).alias("lo"), s.hi.alias("hi")),
            ).otherwise(F.struct(s.lo.alias("lo"), ((s.lo + s.hi) / 2).cast("int").alias("hi")))
        ),
        lambda s: s.lo,
    )
    return keys.join(F.broadcast(array)).withColumn("range", found).drop("los")


def shards_by_bytes(docs: DataFrame, shards: int = 16, ranges: int | None = None) -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot, grown_shard for every row of docs.

    size: UTF-8 bytes of the text (null: none) plus 1; shards hold equal sizes up
    to one record; slot counts each shard's rows from 0 in key order.  Repeated
    rows are rows of their own; null ids pass through; an empty table gives no
    rows; other columns are left out.  ranges: tasks that the keys are dealt over,
    by default one for each million rows, 256 to 16 384.
    """
    keys = keyed(docs)
    ranges = ranges or min(16_384, max(256, keys.count() // 1_000_000))
    ranged = with_range(keys, splitters(keys, ranges))
    # An overfull range (over twice its share) is cut by the high bits of a second hash of its rows' numbers.
    per = ranged.groupBy("range").agg(F.sum("size").alias("bytes"))
    fair = F.sum("bytes").over(Window.partitionBy()) / F.lit(ranges)
    cuts = per.select("range", F.greatest(F.lit(1), F.ceil(F.col("bytes") / fair / 2)).cast("int").alias("cuts"))
    part = F.pmod(F.xxhash64("uid", F.lit(5)), F.col("cuts")).cast("int")
    placed = ranged.join(F.broadcast(cuts), "range").withColumn("sub", part)
    # ranges and their cuts are few (their number is a parameter), so their running sums fit one task
    sums = placed.groupBy("range", "sub").agg(F.sum("size").alias("bytes"), F.count(F.lit(1)).alias("n"))
    before = Window.orderBy("range", "sub").rowsBetween(Window.unboundedPreceding, -1)
    offsets = sums.select(
        "range", "sub",
        F.coalesce(F.sum("bytes").over(before), F.lit(0)).alias("bytes_before"),
        F.coalesce(F.sum("n").over(before), F.lit(0)).alias("rows_before"),
        F.sum("bytes").over(Window.partitionBy()).alias("total"),
    )
    inside = Window.partitionBy("range", "sub").orderBy("h", "uid")
    upto = F.sum("size").over(inside.rowsBetween(Window.unboundedPreceding, 0))
    at = F.col("bytes_before") + upto - F.col("size")
    rows = placed.join(F.broadcast(offsets), ["range", "sub"]).select(
        "doc_id", "size", "text_crc32",
        # exact: decimals, so that 16 * bytes cannot overflow
        F.floor(at.cast("decimal(28,0)") * F.lit(shards) / F.col("total")).cast("int").alias("shard"),
        (F.col("rows_before") + F.row_number().over(inside) - 1).alias("row"),
    )
    rows = written(rows, "shard-rows")
    first = rows.groupBy("shard").agg(F.min("row").alias("first"))
    return rows.join(F.broadcast(first), "shard").select(
        "doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), F.col("shard"),
        (F.col("row") - F.col("first")).cast("long").alias("slot"), F.lit(None).cast("int").alias("grown_shard"),
    )
