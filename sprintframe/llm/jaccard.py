"""N-gram Jaccard join as a T-occurrence search with long lists skipped.

Two sets link when their Jaccard similarity reaches a threshold, so a partner of
a set of n shingles shares at least T of its n inverted lists.  Of those lists
the L = T - C longest are skipped: a partner must then occur in C of the n - L
short ones.  The short lists are merged by shuffles, in which rows of one pair
meet and are counted, and pairs that reach C are kept; the skipped lists are
never merged but probed, by binary search of a candidate's sorted set, when its
overlap is counted.  C is chosen by the length of the longest list: each further
list to be met costs one posting a set and rules out pairs that meet by chance,
which long lists make many of.

Which lists are long is told by one sketch of fixed size: counts of all
shingles of all documents in 2**cells cells, more of them for more documents.
Any order that all documents agree on gives whole results; the sketch only keeps
common passages, whose lists are long anywhere, out of the merge.  Lists far
longer than a cell's mean are dealt over several tasks, whose results are then
joined, so no list has to fit one.

Equal sets are one class and meet once.  Of a list of k classes, first only the
pairs with one hub are looked at, and each class only checks the few hubs that
seem nearest; most groups of copies become connected by that.  Then all pairs of a list that are still in different components are
checked.  Pairs within a component need no check, so a large group of near
copies costs its size, not its square, and no link between components is lost.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import bitmap, broadcast_if_small, forget, gathered, in_bitmap, map_texts, written
from .components import components
from .textops import U64, mix64, shingle_set

#: pairs with hubs that each class checks at first
HUBS = 3
#: parts that a very long list is dealt over
SALTS = 32


def class_id(s: np.ndarray) -> int:
    """Long that names a set: equal for equal sets; 0 for the empty one."""
    if not len(s):
        return 0
    x = np.bitwise_xor.reduce(s) ^ mix64(np.array([s.sum(dtype=U64), len(s)], U64))
    return int((mix64(x[:1] + x[1:] * U64(3)) | U64(1)).view(np.int64)[0])


def parity(s: np.ndarray) -> bytes:
    """Parity of a set's hashes in 2**b cells by their top bits, b the smallest with 2**b >= 2 n, at least 6."""
    b = max(6, (2 * len(s) - 1).bit_length())
    return np.packbits(np.bincount((s >> U64(64 - b)).astype(np.int64), minlength=1 << b).astype(np.uint8) & 1).tobytes()


def parity_distance(a: bytes, b: bytes) -> int:
    """Cells that differ in parity, at the coarser size: no more than the elements in which the sets differ."""
    x, y = np.frombuffer(a, np.uint8), np.frombuffer(b, np.uint8)
    while len(x) != len(y):
        x, y = (x, y) if len(x) > len(y) else (y, x)
        wide = np.unpackbits(x)
        x = np.packbits(wide[0::2] ^ wide[1::2])
    return int(np.bitwise_count(x ^ y).sum())


def _summaries(k: int, cells: int):
    """Per document doc_id, text_hash, n, cls, bits; and at a partition's end its compressed counts."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        import zlib

        counts = np.zeros(1 << cells, np.int32)
        for pdf in batches:
            n, cls, bits = np.zeros(len(pdf), np.int64), np.zeros(len(pdf), np.int64), []
            for i, text in enumerate(pdf["text"]):
                s = shingle_set(text, k)
                n[i], cls[i] = len(s), class_id(s)
                bits.append(parity(s) if len(s) else None)
                # a set's hashes are distinct but may share a cell
                np.add.at(counts, (s >> U64(64 - cells)).astype(np.int64), 1)
            yield pd.DataFrame({"doc_id": pdf["doc_id"].astype("Int64"), "text_hash": pdf["text_hash"], "n": n, "cls": cls, "bits": bits, "counts": None})
        if counts.any():
            yield pd.DataFrame({"doc_id": pd.array([None], "Int64"), "text_hash": pd.array([0], "Int64"), "n": [0], "cls": [0], "bits": [None], "counts": [zlib.compress(counts.astype("<u4").tobytes(), 1)]})

    return run


class Lists:
    """How long the lists of a cell are, as half powers of two of its count; the level from which lists are dealt; and C."""

    def __init__(self, total: np.ndarray) -> None:
        self.cells = len(total).bit_length() - 1
        self.levels = _level(total)
        self.long = int(_level(np.array([max(1000, 8 * total.mean())]))[0])
        self.meet = min(4, 1 + int(np.log2(max(1, total.max()))) // 8)

    def of(self, hashes: np.ndarray) -> np.ndarray:
        return self.levels[(hashes >> U64(64 - self.cells)).astype(np.int64)]


def _level(n: np.ndarray) -> np.ndarray:
    return np.floor(2 * np.log2(np.maximum(n, 1))).astype(np.uint8)


def _lists(sums: DataFrame, cells: int) -> Lists:
    import zlib

    def update(state: np.ndarray | None, pdf: pd.DataFrame) -> np.ndarray:
        state = np.zeros(1 << cells, np.int64) if state is None else state
        for raw in pdf["counts"]:
            state += np.frombuffer(zlib.decompress(raw), "<u4")
        return state

    total = gathered(sums.where(F.col("counts").isNotNull()).select("counts"), update, np.add)
    return Lists(np.zeros(1 << cells, np.int64) if total is None else total)


def _ceil_div(a: int, b: int) -> int:
    return -(-a // b)


def _postings(sent: object, k: int, percent: int):
    """token, cls, n, pos, salt: the short lists of each class, once a partition; pos counts from 1, shortest list first; salt is 0 but for very long lists."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        lists, seen = sent.value, set()
        for pdf in batches:
            out = []
            for text in pdf["text"]:
                s = shingle_set(text, k)
                if not len(s) or (cls := class_id(s)) in seen:
                    continue
                seen.add(cls)
                n = len(s)
                level = lists.of(s)
                order = np.argsort(level, kind="stable")[: n - _ceil_div(percent * n, 100) + lists.meet]
                out.append((s[order].view(np.int64), cls, n, np.where(level[order] > lists.long, 1 + cls % SALTS, 0).astype(np.int32)))
            if out:
                many = [len(x[0]) for x in out]
                yield pd.DataFrame({
                    "token": np.concatenate([x[0] for x in out]), "cls": np.repeat(np.array([x[1] for x in out], np.int64), many), "n": np.repeat(np.array([x[2] for x in out], np.int32), many),
                    "pos": np.concatenate([np.arange(1, m + 1, dtype=np.int32) for m in many]), "salt": np.concatenate([x[3] for x in out]),
                })

    return run


def _small(percent: int, meet: int) -> Column:
    """Whether a posting is among the lists of which a class must share `meet` with a partner at least as large."""
    return F.expr(f"pos <= n - (2 * {percent} * n + {99 + percent}) div {100 + percent} + {meet}")


def _may_meet(n: Column, pos: Column, m: Column, at: Column, percent: int, meet: int) -> Column:
    """Whether two sets with a common list at pos and at, one of their first `meet`, can still reach the overlap that their sizes ask for."""
    return (F.least(n - pos, m - at) + meet) * (100 + percent) >= percent * (n + m)


def _with_sums(postings: DataFrame, sums: dict[str, tuple], keep: str, name: str) -> tuple[DataFrame, DataFrame]:
    """Postings with aggregates over their list, of those lists for which `keep` holds, and the written table they are read from.

    sums: name to (aggregate, column), aggregates that can be taken of their own
    results.  A very long list is summed by salt first, then over its salts.
    """
    dealt = Window.partitionBy("token", "salt")
    part = written(postings.withColumns({c: f(x).over(dealt) for c, (f, x) in sums.items()}).where(f"salt > 0 or ({keep})"), name)
    long = part.where("salt > 0")
    whole = long.groupBy("token").agg(*[f(c).alias(c) for c, (f, _) in sums.items()]).where(keep)
    return part.where("salt = 0").unionByName(long.drop(*sums).join(broadcast_if_small(whole), "token")), part


def _sets(sent: object, k: int):
    """cls, n, body (sorted 64-bit hashes) of the classes in a bitmap, once a partition."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        bm, seen = sent.value, set()
        for pdf in batches:
            out = []
            for text in pdf["text"]:
                s = shingle_set(text, k)
                cls = class_id(s)
                if not len(s) or cls in seen or not in_bitmap(bm, np.array([cls], np.int64).view(U64))[0]:
                    continue
                seen.add(cls)
                out.append((cls, len(s), s.tobytes()))
            yield pd.DataFrame(out, columns=["cls", "n", "body"])

    return run


@F.pandas_udf(T.BooleanType())
def _similar(a: pd.Series, b: pd.Series, percent: pd.Series) -> pd.Series:
    """Whether two sorted sets reach the similarity: the smaller is probed in the larger by binary search."""
    out = np.zeros(len(a), bool)
    for i, (x, y, p) in enumerate(zip(a, b, percent, strict=True)):
        x, y = np.frombuffer(x, U64), np.frombuffer(y, U64)
        x, y = (x, y) if len(x) <= len(y) else (y, x)
        at = np.searchsorted(y, x)
        both = int((y[np.minimum(at, len(y) - 1)] == x).sum())
        out[i] = 100 * both >= p * (len(x) + len(y) - both)
    return pd.Series(out)


@F.pandas_udf(T.LongType())
def _far(a: pd.Series, b: pd.Series) -> pd.Series:
    """At least how many elements two sets differ in, by their parities."""
    return pd.Series([parity_distance(x, y) for x, y in zip(a, b, strict=True)], dtype="int64")


def _possible(pairs: DataFrame, classes: DataFrame, percent: int) -> DataFrame:
    """u, v, far of those pairs of classes that their parities do not rule out; about a twentieth of the sets' bytes move."""
    for side, n, bits in (("u", "n_u", "bits_u"), ("v", "n_v", "bits_v")):
        pairs = pairs.join(classes.select(F.col("cls").alias(side), F.col("n").alias(n), F.col("bits").alias(bits)), side)
    # linked sets of n and m elements differ in at most (n + m) (100 - percent) / (100 + percent)
    near = F.col("far") * (100 + percent) <= (F.col("n_u") + F.col("n_v")) * (100 - percent)
    return pairs.withColumn("far", _far("bits_u", "bits_v")).where(near).select("u", "v", "far")


def _linked(pairs: DataFrame, texts: DataFrame, k: int, percent: int) -> DataFrame:
    """Those pairs (u, v) of classes that reach the similarity, written; only their sets move, once each and once a pair."""
    named = pairs.select(F.explode(F.array("u", "v")).alias("cls"))
    wanted = texts.sparkSession.sparkContext.broadcast(bitmap(named, 23))
    body = map_texts(texts, _sets(wanted, k), "cls long, n int, body binary").dropDuplicates(["cls"]).select("cls", "body")
    one = pairs.join(body.withColumnsRenamed({"cls": "u", "body": "a"}), "u")
    two = one.join(body.withColumnsRenamed({"cls": "v", "body": "b"}), "v")
    return written(two.where(_similar("a", "b", F.lit(percent))).select("u", "v"), "links")


def near_duplicates(docs: DataFrame, k: int = 5, percent: int = 80, cells: int | None = None) -> DataFrame:
    """doc_id, text_hash, n_shingles, component, component_id for every row of docs.

    component names a group of linked shingle sets (null: no shingles); component_id is the smallest doc_id
    reachable by links of at least percent / 100 Jaccard similarity, itself
    included.  Null or blank texts have no shingles and link with nothing.
    Repeated rows stay repeated.  A row with a null id takes part; its component
    is null only if no row it reaches has an id.  An empty table gives no rows.
    Other columns are left out.  cells: logarithm of the sketch's cells, by default
    of four a document, 20 to 24.
    """
    spark = docs.sparkSession
    texts = docs.select("text")
    cells = min(24, max(20, (4 * docs.count()).bit_length())) if cells is None else cells
    summary = written(map_texts(docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("text_hash"), "text"), _summaries(k, cells), "doc_id long, text_hash long, n long, cls long, bits binary, counts binary"), "sets")
    rows = summary.where(F.col("counts").isNull()).select("doc_id", "text_hash", "n", "cls")
    classes = summary.where(F.col("bits").isNotNull()).groupBy("cls").agg(F.first("n").alias("n"), F.first("bits").alias("bits"))
    lists = _lists(summary, cells)

    postings = map_texts(texts, _postings(spark.sparkContext.broadcast(lists), k, percent), "token long, cls long, n int, pos int, salt int").withColumn("small", _small(percent, lists.meet))
    # a list's hub is drawn by hash, so lists of one group have different hubs and each class meets many
    hub = F.when(F.col("small"), F.struct(F.xxhash64("token", "cls").alias("draw"), "n", "cls"))
    shared, shared_at = _with_sums(postings, {"hub": (F.min, hub), "least": (F.min, F.col("cls")), "most": (F.max, F.col("cls"))}, "least < most and hub is not null", "shared-lists")
    shared = shared.select("token", "cls", "n", "pos", "salt", "small", "hub")

    # of the hubs that a class meets and may link with, the three that seem nearest
    sizes = (100 * F.least("n", "hub.n") >= percent * F.greatest("n", "hub.n")) & (F.col("cls") != F.col("hub.cls"))
    met = shared.where(sizes)
    met = met.select(F.col("cls").alias("u"), F.col("hub.cls").alias("v")).distinct()
    nearest = F.row_number().over(Window.partitionBy("u").orderBy("far", "v"))
    hubs = _possible(met, classes, percent).withColumn("nearest", nearest).where(F.col("nearest") <= HUBS).select("u", "v")
    hubs = written(hubs, "hub-pairs")
    first = _linked(hubs, texts, k, percent)
    forget(hubs)
    known = components(first)

    # lists that still hold several components, and in them the pairs across components
    part = shared.select("token", "cls", "n", "pos", "salt", "small").join(known.withColumnRenamed("node", "cls"), "cls", "left")
    part = part.withColumn("component", F.coalesce("component", "cls"))
    mixed, mixed_at = _with_sums(part, {"least": (F.min, F.col("component")), "most": (F.max, F.col("component"))}, "least < most", "mixed-lists")
    mixed = written(mixed.select("token", "cls", "n", "pos", "small", "component").distinct(), "mixed-rows")
    forget(shared_at)
    forget(mixed_at)
    x, y = mixed.where("small").alias("x"), mixed.alias("y")
    # the smaller set of a pair (of equals, the smaller name) meets the other in its `small` lists
    across = x.join(y, F.col("x.token") == F.col("y.token")).where(
        (F.col("x.component") != F.col("y.component")) & ((F.col("x.n") < F.col("y.n")) | ((F.col("x.n") == F.col("y.n")) & (F.col("x.cls") < F.col("y.cls")))) & _may_meet(F.col("x.n"), F.col("x.pos"), F.col("y.n"), F.col("y.pos"), percent, lists.meet)
    )
    overlap = F.expr(f"({percent} * (n_u + n_v) + {99 + percent}) div {100 + percent}")
    merged = across.groupBy(F.col("x.cls").alias("u"), F.col("y.cls").alias("v"), F.col("x.n").alias("n_u"), F.col("y.n").alias("n_v")).agg(F.count(F.lit(1)).alias("met"))
    pairs = merged.where(F.col("met") >= F.least(F.lit(lists.meet), overlap)).select("u", "v")
    cross = written(_possible(pairs, classes, percent).select("u", "v"), "cross-pairs")
    forget(mixed)
    second = _linked(cross, texts, k, percent)
    forget(cross)
    whole = components(first.unionByName(second))

    # smallest id of each class, then of each component
    ids = rows.where("cls <> 0").groupBy("cls").agg(F.min("doc_id").alias("least"))
    named = ids.join(whole.withColumnRenamed("node", "cls"), "cls", "left").withColumn("component", F.coalesce("component", "cls"))
    names = named.select("cls", "component").join(named.groupBy("component").agg(F.min("least").alias("component_id")), "component")
    # a class may hold a third of all rows: rows are spread over its copies of the name
    ways = F.explode(F.array(*[F.lit(i) for i in range(8)]))
    spread = rows.withColumn("way", F.pmod(F.xxhash64("doc_id"), F.lit(8)).cast("int"))
    out = spread.join(names.withColumn("way", ways), ["cls", "way"], "left")
    return out.select("doc_id", "text_hash", F.col("n").alias("n_shingles"), "component", F.coalesce("component_id", "doc_id").alias("component_id"))


def one_of_each(docs: DataFrame, k: int = 5, percent: int = 80) -> DataFrame:
    """The rows of docs, with all their columns, but only one row of each component.

    The row of smallest doc_id (a null id last), then of smallest text hash, stays;
    of rows equal in both, one.  Rows without shingles all stay.
    """
    rows = near_duplicates(docs, k, percent).where("n_shingles > 0")
    key = F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "text_hash")
    groups = rows.select("component", key.alias("key"))
    best = groups.groupBy("component").agg(F.min("key").alias("best"), F.count(F.lit(1)).alias("n"))
    # each kept key, and whether it has more than one row; only keys move, not texts
    ranked = groups.groupBy("component", "key").agg(F.count(F.lit(1)).alias("same")).join(best.where("n > 1"), "component")
    gone = written(ranked.where("key <> best").select("key.doc_id", "key.text_hash"), "copies")
    twice = written(ranked.where("key = best and same > 1").select("key.doc_id", "key.text_hash"), "repeated")
    text_hash = F.xxhash64(docs["text"])
    same = lambda t: docs["doc_id"].eqNullSafe(t["doc_id"]) & (text_hash == t["text_hash"])
    left = docs.join(broadcast_if_small(gone), same(gone), "left_anti")
    if twice.isEmpty():
        return left
    again = docs.join(twice, same(twice), "left_semi").dropDuplicates(["doc_id", "text"])
    return left.join(twice, same(twice), "left_anti").unionByName(again)


#: shingle sets joined with one another shingle by shingle, and the closure of their links
SQL = r"""
WITH RECURSIVE d AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents
), s AS (
  SELECT DISTINCT doc_id, array_to_string(w[p : p + least(5, len(w)) - 1], ' ') AS g FROM (SELECT doc_id, w, unnest(range(1, len(w) - least(5, len(w)) + 2)) AS p FROM d WHERE len(w) > 0)
), n AS (
  SELECT doc_id, count(*) AS n FROM s GROUP BY 1
), both_in AS (
  SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS c FROM s a JOIN s b ON a.g = b.g AND a.doc_id <> b.doc_id GROUP BY 1, 2
), link AS (
  SELECT x, y FROM both_in JOIN n a ON a.doc_id = x JOIN n b ON b.doc_id = y WHERE 100 * c >= 80 * (a.n + b.n - c)
), reach(x, y) AS (
  SELECT x, y FROM link UNION SELECT reach.x, link.y FROM reach JOIN link ON reach.y = link.x
)
SELECT d.doc_id, coalesce(any_value(n.n), 0) AS n_shingles, least(d.doc_id, coalesce(min(reach.y), d.doc_id)) AS component_id
FROM d LEFT JOIN n USING (doc_id) LEFT JOIN reach ON reach.x = d.doc_id GROUP BY d.doc_id
"""
