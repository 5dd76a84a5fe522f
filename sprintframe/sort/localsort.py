"""Sorting within servers, and putting received records in order."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T


def sort_home(df: DataFrame, servers: int) -> DataFrame:
    """Each home in a partition of its own, sorted."""
    return df.repartitionById(servers, "home").sortWithinPartitions("home", "key", "rid")


def local_positions(df: DataFrame, by: str = "home") -> DataFrame:
    """Adds local_pos, from 0, in the order of each server."""
    return df.withColumn("local_pos", F.row_number().over(Window.partitionBy(by).orderBy("key", "rid")) - 1)


def sort_keys_then_gather(df: DataFrame, servers: int) -> DataFrame:
    """As sort_home, but only keys are compared and moved while sorting: values are fetched once, by index."""
    return df.repartitionById(servers, "home").mapInArrow(_gathered(("home", "key", "rid"), None), df.schema)


def _order(keys: pa.Table) -> list[int]:
    """Rows in order of their keys, nulls first.

    The sort is an adaptive merge sort: it finds runs that are in order already,
    such as the sorted chunks that senders sent, and merges them.
    """
    columns = []
    for column in keys.columns:
        values = column.to_pylist()
        columns += [[x is not None for x in values], [0 if x is None else x for x in values]] if column.null_count else [values]
    whole = list(zip(*columns, strict=True))
    return sorted(range(len(whole)), key=whole.__getitem__)


def _gathered(order: tuple[str, ...], place: str | None, chunk: int = 10_000):
    """An index over keys is put in order; then values are copied once, out of the batches in which they came, a chunk at a time."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        got = [b for b in batches if b.num_rows]
        if not got:
            return
        whole = pa.Table.from_batches(got)  # the batches themselves, not a copy
        index = _order(whole.select(list(order)))
        for lo in range(0, len(index), chunk):
            part = whole.take(pa.array(index[lo : lo + chunk], pa.int64()))
            if place:
                part = part.append_column(place, pa.array(range(lo, lo + part.num_rows), pa.int64()))
            yield from part.combine_chunks().to_batches()

    return run


def rearrange(df: DataFrame, mode: str = "keys_then_values", place: str | None = None) -> DataFrame:
    """Received records of each bucket in order; df is partitioned by bucket.

    mode "keys_then_values": sorted runs are merged by key through an index, then
    values are copied once; a bucket must fit its worker's memory.  "together":
    the engine's sort, which spills.  place: a column to be added that holds a
    record's place in its bucket, from 0.
    """
    if mode == "together":
        done = df.sortWithinPartitions("bucket", "key", "rid")
        return done if place is None else done.withColumn(place, (F.row_number().over(Window.partitionBy("bucket").orderBy("key", "rid")) - 1).cast("long"))
    if mode == "keys_then_values":
        schema = df.schema if place is None else T.StructType([*df.schema.fields, T.StructField(place, T.LongType())])
        return df.mapInArrow(_gathered(("bucket", "key", "rid"), place), schema)
    raise ValueError(f"mode {mode!r}")


def merge_runs(df: DataFrame, order: tuple[str, ...]) -> DataFrame:
    """Each partition's sorted runs merged into one."""
    return df.mapInArrow(_gathered(order, None), df.schema)
