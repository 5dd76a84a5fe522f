"""Language identification by a byte convolutional network, trained and run in numpy.

Bytes are embedded, filters of several widths run over fixed-length windows of a
text, each filter keeps its largest response, and a softmax layer turns these
into language shares.  A text's shares are the mean over all its windows,
weighted by their bytes, so every byte of a text counts.

For inference the embedding is multiplied into the filters: a filter's response
is a sum of one table row per byte of its width.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import broadcast_if_small, map_texts, text_bytes
from .learning import crc_mod, filtered, scored

WINDOW = 192
WIDTHS = (2, 3, 4)
UNKNOWN = "und"


def windows(raw: bytes) -> tuple[np.ndarray, np.ndarray]:
    """Bytes of a text in rows of WINDOW (zero-filled at the end), and how many each row has."""
    n = -(-len(raw) // WINDOW)
    out = np.zeros(n * WINDOW, np.uint8)
    out[: len(raw)] = np.frombuffer(raw, np.uint8)
    used = np.full(n, WINDOW, np.int64)
    if n:
        used[-1] = len(raw) - (n - 1) * WINDOW
    return out.reshape(n, WINDOW), used


class ByteNet:
    def __init__(self, langs: list[str], embed: int = 8, filters: int = 12, seed: int = 0) -> None:
        rng = np.random.default_rng(seed)
        self.langs = langs
        self.p = {"emb": rng.normal(0, 0.5, (256, embed)), "out": rng.normal(0, 0.1, (len(WIDTHS) * filters, len(langs))), "bias": np.zeros(len(langs))}
        for w in WIDTHS:
            self.p[f"w{w}"] = rng.normal(0, (2 / (w * embed)) ** 0.5, (w, embed, filters))
            self.p[f"b{w}"] = np.zeros(filters)
        self.p["emb"][0] = 0
        self.m = {k: np.zeros_like(v) for k, v in self.p.items()}
        self.v = {k: np.zeros_like(v) for k, v in self.p.items()}
        self.t = 0

    def _responses(self, x: np.ndarray, w: int) -> np.ndarray:
        e = self.p["emb"][x]
        n = x.shape[1] - w + 1
        return sum(e[:, k : k + n] @ self.p[f"w{w}"][k] for k in range(w)) + self.p[f"b{w}"]

    def step(self, x: np.ndarray, y: np.ndarray, rate: float = 0.01) -> float:
        """One Adam step on windows x with language numbers y; the mean loss."""
        pools, tops = [], []
        for w in WIDTHS:
            r = self._responses(x, w)
            top = r.argmax(1)
            tops.append(top)
            pools.append(np.maximum(np.take_along_axis(r, top[:, None], 1)[:, 0], 0))
        h = np.concatenate(pools, 1)
        z = h @ self.p["out"] + self.p["bias"]
        z = np.exp(z - z.max(1, keepdims=True))
        z /= z.sum(1, keepdims=True)
        loss = -np.log(z[np.arange(len(y)), y] + 1e-12).mean()
        dz = z.copy()
        dz[np.arange(len(y)), y] -= 1
        dz /= len(y)
        g = {k: np.zeros_like(v) for k, v in self.p.items()}
        g["out"], g["bias"] = h.T @ dz, dz.sum(0)
        dh = (dz @ self.p["out"].T) * (h > 0)
        f = dh.shape[1] // len(WIDTHS)
        for i, (w, top) in enumerate(zip(WIDTHS, tops, strict=True)):
            d = dh[:, i * f : (i + 1) * f]
            g[f"b{w}"] = d.sum(0)
            for k in range(w):
                at = np.take_along_axis(x, top + k, 1)
                g[f"w{w}"][k] = np.einsum("bfe,bf->ef", self.p["emb"][at], d)
                np.add.at(g["emb"], at, d[:, :, None] * self.p[f"w{w}"][k].T[None])
        g["emb"][0] = 0
        self.t += 1
        for k in self.p:
            grad = g[k] + 1e-4 * self.p[k]
            self.m[k] = 0.9 * self.m[k] + 0.1 * grad
            self.v[k] = 0.99 * self.v[k] + 0.01 * grad * grad
            self.p[k] = self.p[k] - rate * (self.m[k] / (1 - 0.9**self.t)) / (np.sqrt(self.v[k] / (1 - 0.99**self.t)) + 1e-8)
        return float(loss)

    def tables(self) -> Tables:
        return Tables(self)


class Tables:
    """A trained network as sums of table rows, and its softmax layer."""

    def __init__(self, net: ByteNet) -> None:
        self.langs = net.langs
        f = len(net.p["b2"])
        # offset k serves the filters of width over k; widest filters first, so that they are a prefix
        self.order = sorted(WIDTHS, reverse=True)
        self.rows = []
        for k in range(max(WIDTHS)):
            self.rows.append(np.ascontiguousarray(np.concatenate([net.p["emb"] @ net.p[f"w{w}"][k] for w in self.order if w > k], 1), np.float32))
        self.bias = np.concatenate([net.p[f"b{w}"] for w in self.order]).astype(np.float32)
        at = {w: net.p["out"][i * f : (i + 1) * f] for i, w in enumerate(WIDTHS)}
        self.out, self.out_bias, self.f = np.concatenate([at[w] for w in self.order]), net.p["bias"], f

    def shares(self, x: np.ndarray) -> np.ndarray:
        """Language shares of windows (rows of WINDOW bytes)."""
        out = np.empty((len(x), len(self.langs)))
        for lo in range(0, len(x), 64):
            part = x[lo : lo + 64]
            n = part.shape[1]
            r = self.rows[0][part]
            for k in range(1, len(self.rows)):
                r[:, : n - k, : self.rows[k].shape[1]] += self.rows[k][part[:, k:]]
            # a filter's last positions lack bytes beyond the window
            h = np.concatenate([r[:, : n - w + 1, i * self.f : (i + 1) * self.f].max(1) for i, w in enumerate(self.order)], 1)
            z = np.maximum(h + self.bias, 0) @ self.out + self.out_bias
            z = np.exp(z - z.max(1, keepdims=True))
            out[lo : lo + 64] = z / z.sum(1, keepdims=True)
        return out

    def predict(self, texts: list[str | None]) -> tuple[list[str], np.ndarray]:
        """Language and score (its share) of whole texts; UNKNOWN and 0 without a letter."""
        lang, score = [UNKNOWN] * len(texts), np.zeros(len(texts))
        raws = [(i, text_bytes(t)) for i, t in enumerate(texts) if self.langs and isinstance(t, str) and any(map(str.isalpha, t))]
        lo = 0
        while lo < len(raws):  # some texts at a time, a megabyte or one text
            hi, size = lo, 0
            while hi < len(raws) and (hi == lo or size + len(raws[hi][1]) < 1 << 20):
                size += len(raws[hi][1])
                hi += 1
            cut = [windows(raw) for _, raw in raws[lo:hi]]
            x, used = np.concatenate([c[0] for c in cut]), np.concatenate([c[1] for c in cut])
            first = np.cumsum([0] + [len(c[0]) for c in cut[:-1]])
            total = np.add.reduceat(self.shares(x) * used[:, None], first) / np.add.reduceat(used, first)[:, None]
            for (i, _), row in zip(raws[lo:hi], total, strict=True):
                lang[i], score[i] = self.langs[int(row.argmax())], min(1.0, float(row.max()))
            lo = hi
        return lang, score


def train(samples: list[bytes], langs: list[str], steps: int = 500, batch: int = 96, seed: int = 0) -> Tables:
    """A network fitted to texts with known languages; windows are cut at random, some of them short."""
    names = sorted(set(langs))
    net = ByteNet(names, seed=seed)
    if not names:
        return net.tables()
    rng = np.random.default_rng(seed)
    by: list[list[bytes]] = [[] for _ in names]
    at_name = {n: i for i, n in enumerate(names)}
    for s, x in zip(samples, langs, strict=True):
        by[at_name[x]].append(s)
    steps *= -(-len(names) // 200)  # more languages are not seen less often than 200
    for t in range(steps):
        x, y = np.zeros((batch, WINDOW), np.uint8), rng.integers(0, len(names), batch)
        for i in range(batch):
            raw = by[y[i]][rng.integers(len(by[y[i]]))]
            want = WINDOW if rng.random() < 0.6 else int(rng.integers(4, WINDOW))
            at = int(rng.integers(0, max(1, len(raw) - want + 1)))
            piece = np.frombuffer(raw[at : at + want], np.uint8)
            if rng.random() < 0.15:  # shouted text is text
                piece = np.where((piece >= 97) & (piece <= 122), piece - 32, piece).astype(np.uint8)
            x[i, : len(piece)] = piece
        net.step(x, y, 0.01 if t < steps * 0.7 else 0.003)
    return net.tables()


def sample(docs: DataFrame, allowed: Column, per_lang: int, head: int = 4096, most: int = 80_000) -> tuple[list[bytes], list[str]]:
    """At most per_lang texts of every language, each as up to `head` bytes cut evenly from the whole text.

    Beyond `most` texts in all, languages share those evenly, with one text each at
    least.

    The rows taken have the smallest hashes of their ids; ids and languages are
    picked first, then only those rows' bytes move.  However frequent a language
    is, about 700 of its ids meet in one task.
    """
    known = docs.where(F.col("lang").isNotNull() & (F.octet_length("text") > 0) & allowed).select("doc_id", "lang")
    many = known.groupBy("lang").agg(F.approx_count_distinct("doc_id").alias("n"))  # one row a language and task moves
    per_lang = min(per_lang, max(1, most // max(1, many.count())))
    # ids of small hash, enough of each language by a wide margin, so that what meets by language is bounded
    want = (per_lang + 6 * per_lang**0.5 + 30) * 1.3
    draw = F.shiftrightunsigned(F.xxhash64("doc_id"), 1) / F.lit(float(1 << 63))
    near = known.join(broadcast_if_small(many), "lang").where(draw * F.col("n") < want).select("doc_id", "lang").distinct()
    place = F.row_number().over(Window.partitionBy("lang").orderBy(draw, "doc_id"))
    picked = near.withColumn("place", place).where(F.col("place") <= per_lang).drop("place")

    def cut(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            out = []
            for text in pdf["text"]:
                raw = text_bytes(text)
                step = max(1, -(-len(raw) // head))
                out.append(b"".join(raw[i : i + 256] for i in range(0, len(raw), 256 * step)) if step > 1 else raw)
            yield pd.DataFrame({"doc_id": pdf["doc_id"], "lang": pdf["lang"], "raw": out})

    # `most` rows at most, or one a language, so they may be broadcast; one row an id reaches the driver
    drawn = map_texts(docs.select("doc_id", "lang", "text").join(F.broadcast(picked), ["doc_id", "lang"]), cut, "doc_id long, lang string, raw binary")
    got = drawn.where(F.octet_length("raw") > 0).groupBy("doc_id", "lang").agg(F.min("raw").alias("raw")).toPandas()
    if got.empty:
        return [], []
    got = got.sort_values(["doc_id", "lang"], kind="stable")
    return [bytes(r) for r in got["raw"]], got["lang"].tolist()


def languages(docs: DataFrame, per_lang: int = 400) -> DataFrame:
    """doc_id, held_out, lang_pred, score for every row of docs.

    Learned from text and non-null lang of at most per_lang documents of every
    language (beyond 80 000 in all, fewer of each but at least one), none whose id's crc32 modulo 4 is 2 (held_out).  Text is the only input of a
    prediction.  Null texts and texts without a letter are `und` with score 0, as
    is every text if nothing could be learned.  Repeated rows are judged alike;
    other columns are left out.
    """
    texts, langs = sample(docs, crc_mod(4) != 2, per_lang)
    sent = docs.sparkSession.sparkContext.broadcast(train(texts, langs))
    return scored(docs, lambda t: sent.value.predict(t), crc_mod(4) == 2, "lang_pred string, score double")


def in_known_language(docs: DataFrame, per_lang: int = 400, margin: float = 1 / 15) -> DataFrame:
    """The rows of docs, with all their columns, that are not `und` and whose language stands out.

    Of L learned languages the best must have a share of 1/L + margin (1 - 1/L) at
    least (0.3 for 4): text whose shares are nearly even goes.  Text of a language
    that was not learned goes only if it looks like none of the learned ones.
    """
    texts, langs = sample(docs, crc_mod(4) != 2, per_lang)
    sent = docs.sparkSession.sparkContext.broadcast(train(texts, langs))
    even = 1 / max(1, len(set(langs)))
    least = even + margin * (1 - even)

    def keep(batch: list[str | None]) -> np.ndarray:
        lang, score = sent.value.predict(batch)
        return (np.array(lang, object) != UNKNOWN) & (score >= least)

    return filtered(docs, keep)
