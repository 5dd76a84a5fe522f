"""Benchmark decontamination by winnowing.

Of every 9 consecutive 5-word hashes the smallest is kept (the last of equals),
so any 13 words that a document and a benchmark item share contain a kept hash
of both.  Kept hashes of the documents are joined with those of the items, and
each meeting is extended over the neighbouring words: 13 equal words in a row
are a hit.  An item of fewer than 13 words is one window of its own length, for
which every run of that length is a fingerprint.

A bitmap of fixed size, made from the items' fingerprints, drops most of the
documents' fingerprints where they arise; the join that follows is exact.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import bitmap, broadcast_if_small, in_bitmap, map_texts, text_bytes, written
from .textops import ALNUM, U64, mix64, window_hashes, word_hashes

WINDOW, GRAM = 13, 5


def winnowed(hashes: np.ndarray, width: int) -> np.ndarray:
    """Positions kept: the smallest of each `width` consecutive hashes, of equals the last."""
    if len(hashes) < width:
        return np.empty(0, np.int64)
    views = np.lib.stride_tricks.sliding_window_view(hashes, width)[:, ::-1]
    return np.unique(np.arange(len(views)) + (width - 1 - views.argmin(axis=1)))


def context(words: np.ndarray, at: np.ndarray, window: int, gram: int, outside: int) -> np.ndarray:
    """Words from window - gram before each position to window after it; `outside` where the text has none."""
    reach = window - gram
    padded = np.concatenate([np.full(reach, outside, U64), words, np.full(window, outside, U64)])
    return padded[at[:, None] + np.arange(reach + window)].view(np.int64)


def _item_prints(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    for pdf in batches:
        out = []
        for item, text in zip(pdf["item_id"], pdf["text"], strict=True):
            words = word_hashes(text_bytes(text), ALNUM)
            if not len(words):
                continue
            window = min(WINDOW, len(words))
            gram = GRAM if window == WINDOW else window
            prints = window_hashes(words, gram)
            at = winnowed(prints, window - gram + 1)
            out += [(item, window, fp, list(c)) for fp, c in zip(prints[at].view(np.int64), context(words, at, window, gram, 1), strict=True)]
        yield pd.DataFrame(out, columns=["item_id", "window", "fp", "item_words"])


def _doc_prints(bits: object, shorts: list[int]):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        bm = bits.value
        for pdf in batches:
            out = []
            for doc, own, text in zip(pdf["doc_id"], pdf["own"], pdf["text"], strict=True):
                words = word_hashes(text_bytes(text), ALNUM)
                n = len(words)
                # equal rows of different ids need not meet in one task
                base = int(mix64(np.array([own, 0 if pd.isna(doc) else int(doc)], np.int64).view(U64) + U64(7)).sum(dtype=U64).view(np.int64))
                out.append((doc, own, n, None, None, base, None))
                for window in (WINDOW, *shorts):
                    gram = GRAM if window == WINDOW else window
                    prints = window_hashes(words, gram)
                    if n < window or not (hit := in_bitmap(bm, prints)).any():
                        continue
                    if window == WINDOW:
                        kept = winnowed(prints, window - gram + 1)
                        at = kept[hit[kept]]
                    else:
                        at = np.flatnonzero(hit)
                    out += [(doc, own, n, window, p, fp, list(c)) for p, fp, c in zip(at, prints[at].view(np.int64), context(words, at, window, gram, 0), strict=True)]
            made = pd.DataFrame(out, columns=["doc_id", "own", "n_words", "window", "at", "fp", "doc_words"])
            yield made.astype({"doc_id": "Int64", "window": "Int32", "at": "Int64"})

    return run


def _run(same: Column, reach: Column) -> Column:
    """How many leading entries are true."""
    first = F.array_position(same, False)
    return F.when(first == 0, reach).otherwise(first - 1).cast("long")


def hits(docs: DataFrame, bench: DataFrame, bits: int = 24) -> DataFrame:
    """One row per document row or fingerprint meeting: doc_id, own (hash of the text), n_words, item_id, lo, hi.

    lo and hi bound the hit words (null without a hit).  Rows of fingerprints
    that met nothing, or did not extend to a window, only repeat the document.
    """
    spark = docs.sparkSession
    prints = bench.select("item_id", "text").mapInPandas(_item_prints, "item_id long, window int, fp long, item_words array<long>").where(F.col("item_id").isNotNull())
    # written, as Python steps that follow each other in one task each keep a worker, and its memory, for later tasks too
    items = written(prints, "item-prints")
    shorts = sorted(r.window for r in items.where(F.col("window") < WINDOW).select("window").distinct().collect())  # at most 12
    sent = spark.sparkContext.broadcast(bitmap(items.select("fp"), bits))
    schema = "doc_id long, own long, n_words long, window int, at long, fp long, doc_words array<long>"
    prints = map_texts(docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("own"), "text"), _doc_prints(sent, shorts), schema)
    # a row for each document itself has a hash of its own as fp and no window, so it meets nothing and stays
    met = prints.join(items.dropDuplicates(["item_id", "window", "fp", "item_words"]), ["fp", "window"], "left")
    gram = F.when(F.col("window") == WINDOW, GRAM).otherwise(F.col("window"))
    reach = F.col("window") - gram
    same = F.zip_with("doc_words", "item_words", lambda a, b: a == b)
    left = _run(F.reverse(F.slice(same, F.lit(1), reach)), reach)
    right = _run(F.slice(same, reach + gram + 1, reach), reach)
    good = F.forall(F.slice(same, reach + 1, gram), lambda x: x) & (left + gram + right >= F.col("window"))
    met = met.withColumns({"left": left, "right": right, "gram": gram, "good": good})
    return met.select(
        "doc_id", "own", "n_words", F.col("window").isNull().alias("base"),
        *[F.when(F.col("good"), c).alias(n) for n, c in (("item_id", F.col("item_id")), ("lo", F.col("at") - F.col("left")), ("hi", F.col("at") + F.col("gram") + F.col("right")))],
    )


def by_text(docs: DataFrame, bench: DataFrame, bits: int = 24) -> DataFrame:
    """One row for each doc_id and text: doc_id, own, copies, n_words, n_hit, items, found, contaminated."""
    span = F.when(F.col("lo").isNotNull(), F.struct("lo", "hi"))
    each = hits(docs, bench, bits).groupBy("doc_id", "own", "n_words").agg(
        F.count_if("base").alias("copies"), F.array_sort(F.collect_set(span)).alias("found"), F.collect_set("item_id").alias("items")
    )
    covered = F.aggregate(
        "found",
        F.struct(F.lit(0).cast("long").alias("n"), F.lit(0).cast("long").alias("upto")),
        lambda s, x: F.struct((s.n + F.greatest(F.lit(0).cast("long"), x["hi"] - F.greatest(x["lo"], s.upto))).alias("n"), F.greatest(s.upto, x["hi"]).alias("upto")),
        lambda s: s.n,
    )
    each = each.withColumn("n_hit", covered)
    return each.withColumn("contaminated", (F.col("n_hit") > 0) & (20 * F.col("n_hit") >= F.col("n_words")))


def decontaminated(docs: DataFrame, bench: DataFrame, bits: int = 24) -> DataFrame:
    """doc_id, n_words, n_hit, n_items, items_sha256, contaminated, spans for every row of docs.

    Null or empty texts have no words.  Repeated rows stay repeated; rows of one
    id and different texts are judged apart.  Items of one id count as one item;
    an item without id or words is left out.  Empty tables are fine; other
    columns are left out.
    """
    names = F.array_join(F.array_sort(F.transform("items", lambda i: i.cast("string"))), ",")
    return by_text(docs, bench, bits).select(
        "doc_id", "n_words", "n_hit", F.size("items").cast("long").alias("n_items"), F.sha2(names, 256).alias("items_sha256"), "contaminated", F.col("found").alias("spans"),
        F.explode(F.sequence(F.lit(1).cast("long"), "copies")).alias("copy"),
    ).drop("copy")


def clean(docs: DataFrame, bench: DataFrame, bits: int = 24) -> DataFrame:
    """The rows of docs, with all their columns, that decontaminated() does not call contaminated."""
    bad = written(by_text(docs, bench, bits).where("contaminated").select(F.col("doc_id").alias("_id"), F.col("own").alias("_own")), "contaminated")
    return docs.join(broadcast_if_small(bad), docs["doc_id"].eqNullSafe(bad["_id"]) & (F.xxhash64(docs["text"]) == bad["_own"]), "left_anti")


#: every window of every item looked up in every window of every document of the same length
SQL = r"""
WITH d AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents
), i AS (
  SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM benchmark
), iw AS (
  SELECT DISTINCT item_id, k, array_to_string(w[p : p + k - 1], ' ') AS win
  FROM (SELECT item_id, w, least(13, len(w)) AS k, unnest(range(1, len(w) - least(13, len(w)) + 2)) AS p FROM i WHERE len(w) > 0)
), dw AS (
  SELECT doc_id, k, p, array_to_string(w[p : p + k - 1], ' ') AS win
  FROM (SELECT doc_id, w, k, unnest(range(1, len(w) - k + 2)) AS p FROM d, (SELECT DISTINCT k FROM iw) WHERE len(w) >= k)
), hit AS (
  SELECT doc_id, k, p, item_id FROM dw JOIN iw USING (k, win)
), n AS (
  SELECT doc_id, count(DISTINCT spot) AS n_hit FROM (SELECT doc_id, unnest(range(p, p + k)) AS spot FROM hit) GROUP BY 1
), found AS (
  SELECT doc_id, count(*) AS n_items, string_agg(name, ',' ORDER BY name) AS names FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS name FROM hit) GROUP BY 1
)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items, sha256(coalesce(names, '')) AS items_sha256,
       coalesce(n_hit, 0) > 0 AND 20 * coalesce(n_hit, 0) >= len(w) AS contaminated
FROM d LEFT JOIN n USING (doc_id) LEFT JOIN found USING (doc_id)
"""
