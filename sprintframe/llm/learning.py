"""Bounded labelled samples, and scoring of all rows by a small model sent to the tasks."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import give_back, map_texts, small_batches


def crc_mod(n: int) -> Column:
    """crc32 of doc_id as text, modulo n; null for a null id."""
    return F.crc32(F.col("doc_id").cast("string")) % n


def labelled_sample(docs: DataFrame, labels: DataFrame, allowed: Column, bound: int, featurise: Callable[[str | None], object], kind: str) -> tuple[list, np.ndarray, dict[int, int]]:
    """Features and labels (0/1) of at most `bound` documents, half of each label where there are enough; and how many each label has in all.

    labels: doc_id, y; a document with several labels counts as its largest.
    The sample is the rows of smallest hash of their id, so it does not depend on
    how the table is laid out.  Texts are read where they lie; only features move.
    """
    known = labels.where(F.col("y").isNotNull() & F.col("doc_id").isNotNull() & allowed).groupBy("doc_id").agg(F.max("y").alias("y"))
    counts = {int(r.y): r.n for r in known.groupBy("y").agg(F.count(F.lit(1)).alias("n")).collect()}
    share = {y: min(n, max(bound // 2, bound - sum(m for z, m in counts.items() if z != y))) for y, n in counts.items()}
    picked = None
    for y, n in sorted(share.items()):
        rows = known.where(F.col("y") == y).orderBy(F.xxhash64("doc_id"), "doc_id").limit(n)
        picked = rows if picked is None else picked.unionByName(rows)
    if picked is None:
        return [], np.empty(0), counts

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            yield pd.DataFrame({"doc_id": pdf["doc_id"], "y": pdf["y"], "x": [featurise(t) for t in pdf["text"]]})

    # the sample has at most `bound` rows, so it may be broadcast
    known_texts = docs.select("doc_id", F.col("text").alias("text")).join(F.broadcast(picked), "doc_id")
    # one row an id reaches the driver, however often the table repeats it
    got = map_texts(known_texts, run, f"doc_id long, y int, x {kind}").groupBy("doc_id").agg(F.min(F.struct("y", "x")).alias("r")).select("doc_id", "r.y", "r.x").toPandas()
    got = got.sort_values("doc_id", kind="stable")
    return got["x"].tolist(), got["y"].to_numpy(np.int64), counts


def scored(docs: DataFrame, score: Callable[[list[str | None]], tuple], held_out: Column, columns: str) -> DataFrame:
    """doc_id, held_out and the score's columns for every row; texts are scored whole, batch by batch."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        names = [c.split()[0] for c in columns.split(", ")]
        for pdf in batches:
            out = score(pdf["text"].to_list())
            yield pd.DataFrame({"doc_id": pdf["doc_id"].astype("Int64"), "held_out": pdf["held_out"], **dict(zip(names, out, strict=True))})

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(held_out, F.lit(False)).alias("held_out"), "text")
    return map_texts(rows, run, f"doc_id long, held_out boolean, {columns}")


def filtered(docs: DataFrame, keep: Callable[[list[str | None]], np.ndarray]) -> DataFrame:
    """The rows of docs, all columns as they are, whose text `keep` accepts; one pass, no shuffle."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            at = batch.schema.get_field_index("text")
            for lo in range(0, batch.num_rows, 400):
                some = batch.slice(lo, 400)
                yield some.filter(pa.array(np.asarray(keep(some.column(at).to_pylist()), bool)))
        give_back()

    small_batches(docs.sparkSession)
    return docs.mapInArrow(run, docs.schema)


def sigmoid(x: np.ndarray) -> np.ndarray:
    return 0.5 * (1 + np.tanh(0.5 * np.asarray(x, np.float64)))
