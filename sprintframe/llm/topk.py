"""Exact top-k by inner product: query blocks times shards, tile by tile.

Vectors are packed into tiles and tiles dealt to shards; queries are packed into
blocks, and every shard gets every block.  A task keeps the tiles of its shard,
multiplies each block that comes along with them tile by tile, keeps each query's
best k of a tile by partial selection, and folds tiles into one list.  Lists of
different shards are merged in a tree of two levels.  Work is the product of
queries and vectors, as an exact answer needs; no task holds more than one shard,
one block and k results for each query of it, the driver holds none of them, and
the plan is the same for any number of queries.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import give_back, small_batches

NOTHING = -(2**63)


def unpack(ids: pa.Array, vecs: pa.Array, scale: float) -> tuple[np.ndarray, list[tuple[int, np.ndarray, np.ndarray]]]:
    """Row numbers that take part, and per dimension: (dimension, rows, matrix of floor(scale * x) as doubles)."""
    offsets = vecs.offsets.to_numpy()
    values = vecs.values.to_numpy(zero_copy_only=False).astype(np.float64)
    bad = np.concatenate([[0], np.cumsum(~np.isfinite(values))])
    lens = np.diff(offsets)
    ok = np.asarray(vecs.is_valid()) & np.asarray(ids.is_valid()) & (bad[offsets[1:]] == bad[offsets[:-1]])
    out = []
    for d in np.unique(lens[ok]):
        rows = np.flatnonzero(ok & (lens == d))
        at = offsets[rows][:, None] + np.arange(d)
        out.append((int(d), rows, np.floor(scale * values[at])))
    return np.flatnonzero(ok), out


def tile_best(q: np.ndarray, q_ids: np.ndarray, x: np.ndarray, x_ids: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Scores and ids (queries by at most k, best first) of one tile; a query's own id does not count.

    x_ids must be sorted: of equal scores the smaller column, so the smaller id, is better.
    """
    width = len(x_ids)
    most = float(np.abs(q).max(initial=0)) * float(np.abs(x).max(initial=0)) * max(1, q.shape[1])
    if most * (width + 1) < 2**53:
        key = (q @ x.T) * width
        key += np.arange(width - 1, -1, -1, dtype=np.float64)
        low = -np.inf
    else:  # products beyond a double's integers: exact, slower
        key = np.array([[int(sum(int(a) * int(b) for a, b in zip(r, c, strict=True))) for c in x] for r in q], object).reshape(len(q), width) * width
        key = key + np.arange(width - 1, -1, -1).astype(object)
        low = -(10**700)
    lo, hi = np.searchsorted(q_ids, x_ids, "left"), np.searchsorted(q_ids, x_ids, "right")
    for j in np.flatnonzero(hi > lo):
        key[lo[j] : hi[j], j] = low
    if width > k:
        top = np.argpartition(key, width - k, axis=1)[:, width - k :] if key.dtype != object else np.argsort(key, axis=1)[:, width - k :]
        key = np.take_along_axis(key, top, 1)
    else:
        top = np.broadcast_to(np.arange(width), key.shape)
    order = np.argsort(-key, axis=1)
    key, top = np.take_along_axis(key, order, 1), np.take_along_axis(top, order, 1)
    gone = key == low
    if key.dtype == object:
        scores = np.array([[NOTHING if g else min(max(v // width, NOTHING + 1), 2**63 - 1) for v, g in zip(r, s, strict=True)] for r, s in zip(key, gone, strict=True)], np.int64).reshape(key.shape)
    else:
        scores = np.where(gone, NOTHING, np.floor(np.where(gone, 0, key) / width).astype(np.int64))
    return scores, x_ids[top]


def merged(a: tuple[np.ndarray, np.ndarray], b: tuple[np.ndarray, np.ndarray], k: int) -> tuple[np.ndarray, np.ndarray]:
    """The best k of two lists for each query: higher score, then smaller id."""
    scores, ids = np.concatenate([a[0], b[0]], 1), np.concatenate([a[1], b[1]], 1)
    best = np.lexsort((ids, np.where(scores == NOTHING, 1, 0), -scores.astype(np.float64)) if np.abs(scores[scores != NOTHING]).max(initial=0) < 2**53 else (ids, ~scores), axis=1)[:, :k]
    return np.take_along_axis(scores, best, 1), np.take_along_axis(ids, best, 1)


def exact_topk(vectors: DataFrame, is_query: Column, k: int = 5, scale: float = 256.0, block: int = 2048, tile: int = 2048, shard_values: int = 1 << 24) -> DataFrame:
    """query_id, rank (from 1), vec_id, score: each query's k highest inner products of floor(scale * vector).

    vectors needs vec_id and embedding; is_query picks the query rows; every row
    but the query's own (same vec_id) is a candidate.  Ties go to the smaller
    vec_id.  Rows whose id or vector is null, or whose vector holds null or
    non-finite components, take no part; vectors of different length are not
    compared.  Query rows equal in id and vector count once; candidates are rows.
    A query without candidates gives no rows; an empty table gives none.  Other
    columns are left out.  A shard holds about shard_values components, and there
    are as many shards as the session has cores at least.
    """
    spark = vectors.sparkSession
    slim = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").cast("array<double>").alias("embedding"), F.coalesce(is_query, F.lit(False)).alias("asked"))
    slim = slim.where(F.col("vec_id").isNotNull() & F.col("embedding").isNotNull())
    values = slim.agg(F.sum(F.size("embedding").cast("long"))).first()[0] or 0
    shards = max(spark.sparkContext.defaultParallelism, -(-values // shard_values))
    asked = slim.where("asked").select("vec_id", "embedding", F.xxhash64("embedding").alias("q")).dropDuplicates(["vec_id", "q"])
    packed = "vec_ids binary, keys binary, dim int, body binary"
    tiles = slim.select("vec_id", "embedding", F.lit(0).cast("long").alias("q")).mapInArrow(_packed(tile, scale), packed).select(F.lit(False).alias("asks"), F.pmod(F.xxhash64("vec_ids"), F.lit(shards)).cast("int").alias("shard"), "*")
    # blocks of queries, not rows, are repeated for each shard
    blocks = asked.select("vec_id", "embedding", "q").mapInArrow(_packed(block, scale), packed).select(F.lit(True).alias("asks"), F.explode(F.sequence(F.lit(0), F.lit(shards - 1))).alias("shard"), "*")
    met = tiles.unionByName(blocks).repartitionById(shards, "shard").sortWithinPartitions("shard", "asks")
    small_batches(spark, 8, 8 << 20)
    lists = met.mapInArrow(_searched(k), "query_id long, q long, part int, vec_id long, score long")
    best = lambda *by: F.row_number().over(Window.partitionBy("query_id", "q", *by).orderBy(F.desc("score"), "vec_id"))
    lists = lists.withColumn("limb", F.floor(F.sqrt("part")).cast("int")).withColumn("rank", best("limb")).where(F.col("rank") <= k)
    return lists.withColumn("rank", best()).where(F.col("rank") <= k).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")


def _packed(rows: int, scale: float):
    """Rows (vec_id, embedding, q) as matrices of up to `rows` vectors of one length, in order of ids."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, list[tuple[np.ndarray, np.ndarray, np.ndarray]]] = {}

        def matrix(d: int) -> pa.RecordBatch:
            ids, keys, m = (np.concatenate(x) for x in zip(*held.pop(d), strict=True))
            order = np.argsort(ids, kind="stable")
            # half the bytes where they hold every number exactly
            m = m[order].astype(np.float32 if np.abs(m).max(initial=0) < 1 << 24 else np.float64)
            return pa.RecordBatch.from_pydict({"vec_ids": [ids[order].tobytes()], "keys": [keys[order].tobytes()], "dim": pa.array([d], pa.int32()), "body": [m.tobytes()]})

        for batch in batches:
            for lo in range(0, batch.num_rows, rows):
                part = batch.slice(lo, rows)
                ids, keys = (part.column(i).to_numpy(zero_copy_only=False) for i in (0, 2))
                for d, at, m in unpack(part.column(0), pa.concat_arrays([part.column(1)]), scale)[1]:
                    if sum(len(x[0]) for x in held.get(d, ())) + len(at) > rows:
                        yield matrix(d)
                    held.setdefault(d, []).append((ids[at].astype(np.int64), keys[at].astype(np.int64), m))
        for d in list(held):
            yield matrix(d)

    return run


def _searched(k: int):
    """Best lists of each block of queries over the tiles of a shard, which come first and stay in memory."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tiles: dict[tuple[int, int], list[tuple[np.ndarray, np.ndarray]]] = {}
        for batch in batches:
            for row in batch.to_pylist():
                ids, d, shard = np.frombuffer(row["vec_ids"], np.int64), row["dim"], row["shard"]
                m = np.frombuffer(row["body"], np.float32 if len(row["body"]) == 4 * d * len(ids) else np.float64).reshape(len(ids), d)
                if not row["asks"]:
                    tiles.setdefault((shard, d), []).append((m, ids))
                    continue
                best = None
                for x, x_ids in tiles.get((shard, d), ()):
                    got = tile_best(m.astype(np.float64), ids, x.astype(np.float64), x_ids, k)
                    best = got if best is None else merged(best, got, k)
                if best is None:
                    continue
                scores, found = best
                real, wide = (scores != NOTHING).ravel(), scores.shape[1]
                keys = np.frombuffer(row["keys"], np.int64)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(np.repeat(ids, wide)[real]), pa.array(np.repeat(keys, wide)[real]), pa.array(np.full(int(real.sum()), shard, np.int32)), pa.array(found.ravel()[real]), pa.array(scores.ravel()[real])],
                    names=["query_id", "q", "part", "vec_id", "score"],
                )
        give_back()

    return run


SQL = """
WITH v AS (
  SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(256 * CAST(x AS DOUBLE)) AS DOUBLE)) AS e FROM embeddings
  WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0
), s AS (
  SELECT q.vec_id AS query_id, c.vec_id, CAST(list_inner_product(q.e, c.e) AS BIGINT) AS score
  FROM v q, v c WHERE q.vec_id % 50 = 0 AND q.vec_id <> c.vec_id
)
SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) AS rank, vec_id, score
FROM s QUALIFY rank <= 5
"""
