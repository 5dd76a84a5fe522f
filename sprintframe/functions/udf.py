"""Python and SQL functions around the sort: searches, aggregates, alignments, table functions."""

from __future__ import annotations

from bisect import bisect_right
from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..catalogue import Catalogue, Tables
from ..plans.methods import BUCKETS, COUNTS, M, TWO, orders, sql_orders, sql_pivots, sql_splitters, whole
from ..sort import exchange, localsort, partition, splittersort

C = Catalogue()


def bucket_search(cuts: list[tuple]) -> Callable[[Column, Column], Column]:
    """Bucket of (key, rid) by bisection, over Arrow batches."""

    @F.pandas_udf("int")
    def found(key: pd.Series, rid: pd.Series) -> pd.Series:
        return pd.Series([bisect_right(cuts, x) for x in zip(key, rid, strict=True)], dtype="int32")

    return found


def excess(n: pd.Series) -> float:
    """The largest count over the average, less 1."""
    return float(n.max() / n.mean() - 1)


def weighted_splitters(servers: int, schema: str = "group int, idx int, key string, rid long") -> Callable[[pd.DataFrame], pd.DataFrame]:
    """Splitters of one group's pivots (columns group, key, rid, home, j, w2), for many small independent groups."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        p = pdf.sort_values(["key", "rid", "home", "j"])
        upto = p["w2"].cumsum().to_numpy()
        at = np.searchsorted(upto * servers, np.arange(1, servers) * upto[-1])
        return pd.DataFrame({"group": p["group"].iloc[0], "idx": np.arange(1, servers), "key": p["key"].to_numpy()[at], "rid": p["rid"].to_numpy()[at]})

    return run


def align(keys: pd.DataFrame, values: pd.DataFrame) -> pd.DataFrame:
    """Values in the order of their keys, of one bucket."""
    return keys.sort_values(["key", "rid"]).merge(values, on="rid", how="left")[["bucket", "rid", "val"]]


class Lockstep:
    """Messages of a shuffle in lock-step, as a table function."""

    def eval(self, servers: int):
        for step in range(1, servers):
            for src in range(servers):
                yield step, src, (src + step) % servers


def register(spark: SparkSession) -> None:
    """SQL names: sf_bucket16(key) by first hex digit, and the table function sf_lockstep(servers)."""
    from pyspark.sql.functions import udtf

    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION sf_bucket16(k STRING) RETURNS INT RETURN CAST(conv(substring(k, 1, 1), 16, 10) AS INT)")
    spark.udtf.register("sf_lockstep", udtf(Lockstep, returnType="round int, src int, dst int"))


@C.add("udf_bucket_search", whole(sql_orders()) + "SELECT rid, bucket FROM bk")
def _(spark, d):
    df = orders(spark, d)
    return df.select("rid", bucket_search(splittersort.boundaries(df, M, TWO))("key", "rid").alias("bucket"))


@C.add("udaf_excess", f"WITH c AS ({whole(sql_orders())}{COUNTS}) SELECT round(max(n) / avg(n) - 1, 6) AS excess FROM c")
def _(spark, d):
    from ..measures import bucket_counts

    largest = F.pandas_udf(excess, "double")
    counts = bucket_counts(splittersort.bucketed(orders(spark, d), M, TWO), M)  # one row a bucket
    return counts.groupBy(F.lit(1).alias("g")).agg(largest("n").alias("excess")).select(F.round("excess", 6).alias("excess"))


@C.add("udaf_weighted_splitters", f"WITH {sql_orders()}, {sql_pivots('weighted', M)}, {sql_splitters('weighted')} SELECT idx, key, rid FROM spl")
def _(spark, d):
    pivots = partition.PartitionPlan().pivots(orders(spark, d), M).withColumn("group", F.lit(0))
    return pivots.groupBy("group").applyInPandas(weighted_splitters(M), "group int, idx int, key string, rid long").drop("group")


@C.add("udf_merge_runs", f"WITH {sql_orders()}, {sql_pivots('weighted', M)}, {sql_splitters('weighted')}, {BUCKETS} SELECT rid, bucket FROM bk")
def _(spark, d):
    moved = exchange.by_bucket(splittersort.bucketed(orders(spark, d), M, TWO), M)
    return localsort.merge_runs(moved, ("bucket", "key", "rid")).select("rid", "bucket")


@C.add("udf_cogroup_align", whole(sql_orders()) + "SELECT bucket, rid, val FROM bk")
def _(spark, d):
    df = splittersort.bucketed(orders(spark, d, val=True), M, TWO)
    keys, values = df.select("bucket", "key", "rid"), df.select(F.col("bucket").alias("b"), "rid", "val")
    return keys.groupBy("bucket").cogroup(values.groupBy("b")).applyInPandas(align, "bucket int, rid long, val string")


@C.add("udtf_schedule", "SELECT CAST((d - s + 8) % 8 AS INTEGER) AS round, CAST(s AS INTEGER) AS src, CAST(d AS INTEGER) AS dst FROM range(8) a(s), range(8) b(d) WHERE s <> d")
def _(spark, d):
    register(spark)
    return spark.sql("SELECT * FROM sf_lockstep(8)")


@C.add("udf_scalar_python", "SELECT o_orderkey, o_orderkey % 97 AS m FROM orders")
def _(spark, d):
    f = F.udf(lambda x: x % 97, "long", useArrow=True)
    return Tables(spark, d).orders.select("o_orderkey", f("o_orderkey").alias("m"))


@C.add("sql_function_bucket", "SELECT o_orderkey, CAST(('0x' || substr(md5(CAST(o_orderkey AS VARCHAR)), 1, 1)) AS INTEGER) AS bucket FROM orders")
def _(spark, d):
    register(spark)
    Tables(spark, d).orders.createOrReplaceTempView("sf_orders")
    return spark.sql("SELECT o_orderkey, sf_bucket16(md5(CAST(o_orderkey AS STRING))) AS bucket FROM sf_orders")
