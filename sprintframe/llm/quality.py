"""Text quality by pairwise ranking (Bradley-Terry).

A document is a fixed vector of text statistics.  Preference pairs take one
document of label 1 and one of label 0; the logistic loss on their feature
difference fits one score function.  All labelled documents are learned from, in
groups by a hash of their ids, and all pairs within a group count.  The threshold
is a quantile of scores: the share of label 0 among all labelled documents.
Scores are mapped to 0..1 so that the threshold falls on the wanted cut.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import forget, gathered, map_texts, ranked, text_bytes, written
from .learning import crc_mod, filtered, labelled_sample, scored, sigmoid  # noqa: F401
from .textops import BLANK_SEPARATED, U64, word_hashes, word_spans

NAMES = ["log_words", "log_word_bytes", "distinct", "top_word_again", "repeats", "long_run", "upper", "digits", "marks", "symbols", "mark_pairs", "beyond_ascii", "log_lines", "line_words", "same_lines", "marked_words", "has_words"]


def statistics(text: str | None) -> np.ndarray:
    """The features of a text, in the order of NAMES; all zero without words."""
    raw = text_bytes(text)
    words = word_hashes(raw, BLANK_SEPARATED)
    out = np.zeros(len(NAMES))
    if not len(words):
        return out
    b, starts, ends = word_spans(raw, BLANK_SEPARATED)
    counts = np.bincount(b, minlength=256).astype(float)
    total = (ends - starts).sum()
    upper, lower = counts[65:91].sum(), counts[97:123].sum()
    digits = counts[48:58].sum()
    marks = counts[33:48].sum() + counts[58:65].sum() + counts[91:97].sum() + counts[123:127].sum()
    symbols = marks - counts[[33, 34, 39, 40, 41, 44, 45, 46, 58, 59, 63]].sum()
    is_mark = (b > 32) & (b < 127) & ~(((b >= 48) & (b < 58)) | ((b >= 65) & (b < 91)) | ((b >= 97) & (b < 123)))
    same = words[1:] == words[:-1]
    _, many = np.unique(words, return_counts=True)
    turns = np.flatnonzero(np.r_[True, ~same, True])
    lines = raw.split(b"\n")
    full = [x for x in lines if x.strip()]
    out[:] = (
        np.log1p(len(words)), np.log(total / len(words)), len(many) / len(words), (many.max() - 1) / len(words), same.mean() if len(same) else 0, np.log(np.diff(turns).max()),
        upper / max(1, upper + lower), digits / total, marks / total, symbols / total, (is_mark[1:] & is_mark[:-1]).mean() if len(b) > 1 else 0, counts[128:].sum() / total,
        np.log1p(len(full)), np.log1p(len(words) / max(1, len(full))), 1 - len(set(full)) / max(1, len(full)), is_mark[ends - 1].mean(), 1,
    )
    return out


def expanded(x: np.ndarray) -> np.ndarray:
    """Features and square roots of the shares among them, so that small shares tell too."""
    return np.concatenate([x, np.sqrt(np.clip(x, 0, None))], axis=1)


class Ranker:
    def __init__(self, mean: np.ndarray, scale: np.ndarray, weights: np.ndarray, middle: float, cut: float) -> None:
        self.mean, self.scale, self.weights, self.middle, self.cut = mean, scale, weights, middle, cut

    def raw(self, x: np.ndarray) -> np.ndarray:
        return standard(x, self.mean, self.scale) @ self.weights

    def score(self, x: np.ndarray) -> np.ndarray:
        """0..1; the threshold's raw score becomes `cut`."""
        return sigmoid(self.raw(x) - self.middle + np.log(self.cut / (1 - self.cut)))


def pair_sums(good: np.ndarray, bad: np.ndarray, w: np.ndarray) -> np.ndarray:
    """Over all pairs of a row of good and a row of bad: their number, logistic loss, its gradient and its second derivatives, laid end to end."""
    d = len(w)
    out = np.zeros(2 + d + d * d)
    right = bad @ w
    for lo in range(0, len(good), 1024):
        some = good[lo : lo + 1024]
        gap = (some @ w)[:, None] - right
        miss = sigmoid(-gap)
        bend = miss * (1 - miss)
        cross = some.T @ bend @ bad
        out[0] += gap.size
        out[1] += np.logaddexp(0, -gap).sum()
        out[2 : 2 + d] += bad.T @ miss.sum(0) - some.T @ miss.sum(1)
        out[2 + d :] += ((some.T * bend.sum(1)) @ some + (bad.T * bend.sum(0)) @ bad - cross - cross.T).ravel()
    return out


def newton(look: Callable[[np.ndarray], np.ndarray], d: int, decay: float, steps: int = 25) -> np.ndarray:
    """The weights of least mean loss and decay; look: pair_sums over everything learned from, at given weights."""
    w, best, step = np.zeros(d), np.inf, np.zeros(d)
    for _ in range(steps):
        got = look(w)
        loss = got[1] / got[0] + decay * (w @ w) / 2
        if loss > best:  # too far
            step = step / 2
            w = w - step
        else:
            best = loss
            bend = got[2 + d :].reshape(d, d) / got[0] + decay * np.eye(d)
            step = -np.linalg.solve(bend, got[2 : 2 + d] / got[0] + decay * w)
            w = w + step
        if np.abs(step).max() < 1e-5:
            break
    return w


def standard(x: np.ndarray, mean: np.ndarray, scale: np.ndarray) -> np.ndarray:
    return np.clip((expanded(x) - mean) / scale, -6, 6)


def train(x: np.ndarray, y: np.ndarray, low_share: float, cut: float, decay: float = 1e-3) -> Ranker:
    """Fits to all pairs of the rows of x; low_share: share of label 0 among all labelled documents."""
    z = expanded(x) if len(x) else np.zeros((0, 2 * len(NAMES)))
    mean = z.mean(0) if len(z) else np.zeros(z.shape[1])
    scale = np.maximum(z.std(0), 1e-3) if len(z) else np.ones(z.shape[1])
    z = np.clip((z - mean) / scale, -6, 6)
    good, bad = np.flatnonzero(y == 1), np.flatnonzero(y == 0)
    if not len(good) or not len(bad):
        return Ranker(mean, scale, np.zeros(z.shape[1]), 0.0, cut)
    w = newton(lambda w: pair_sums(z[good], z[bad], w), z.shape[1], decay)
    s = z @ w
    # quantile of all labelled documents, where x holds only some of them
    weight = np.where(y == 1, (1 - low_share) / len(good), low_share / len(bad))
    order = np.argsort(s)
    at = int(np.searchsorted(np.cumsum(weight[order]), low_share))
    at = min(max(at, 0), len(s) - 2)
    middle = 0.5 * (s[order[at]] + s[order[at + 1]])
    return Ranker(mean, scale, w, float(middle), cut)


#: rows that are paired with each other, and rows of the rarer label among them at least, on average
GROUP, RARE = 2048, 32


def features(docs: DataFrame) -> DataFrame:
    """doc_id, held_out, x for every row of docs, written."""
    return written(scored(docs, lambda texts: (list(np.array([statistics(t) for t in texts])),), crc_mod(5) == 0, "x array<double>"), "quality-features")


def _moments(rows: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """Mean and scale of the expanded features."""

    def update(state: np.ndarray | None, pdf: pd.DataFrame) -> np.ndarray:
        z = expanded(np.stack(pdf["x"]))
        one = np.concatenate([np.full(z.shape[1], float(len(z))), z.sum(0), (z * z).sum(0)])
        return one if state is None else state + one

    n, total, squares = gathered(rows.select("x"), update, np.add, ways=4, in_place=True).reshape(3, -1)
    mean = total / n
    return mean, np.maximum(np.sqrt(np.maximum(squares / n - mean * mean, 0)), 1e-3)


def _grouped(rows: DataFrame, n: dict[int, int]) -> DataFrame:
    """good, bad: features of the rows of each group.  Every row is in one group; those of a rare label are in several, so that no group lacks it."""
    groups = -(-sum(n.values()) // GROUP)
    rare = min(n, key=lambda y: n[y])
    copies = min(groups, max(1, -(-RARE * groups // n[rare])))
    times = F.when(F.col("y") == rare, F.lit(copies)).otherwise(F.lit(1))
    again = rows.withColumn("again", F.explode(F.sequence(F.lit(0), times - 1)))
    place = F.pmod(F.xxhash64("doc_id") + F.col("again") * (groups // copies), F.lit(groups))

    def pack(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("doc_id", kind="stable")
        raw = lambda y: b"".join(np.asarray(x, "<f8").tobytes() for x in pdf["x"][pdf["y"] == y])
        return pd.DataFrame({"good": [raw(1)], "bad": [raw(0)]})

    return written(again.select("doc_id", "y", "x", place.alias("place")).groupBy("place").applyInPandas(pack, "good binary, bad binary"), "quality-groups")


def fitted(feats: DataFrame, labels: DataFrame, threshold: float = 0.3, decay: float = 1e-3) -> Ranker:
    """A ranker learned from labels.quality of all documents of features() but those whose id's crc32 is a multiple of 5.

    Means, pairs and the threshold come from every labelled document: each is paired
    with all of the other label in its group, and passes over the groups add up
    what Newton's method needs.  The threshold is found by counting scores.
    """
    spark = feats.sparkSession
    known = labels.select("doc_id", F.col("quality").cast("int").alias("y")).where(F.col("y").isin(0, 1) & F.col("doc_id").isNotNull() & (crc_mod(5) != 0)).groupBy("doc_id").agg(F.max("y").alias("y"))
    # a document counts once, however often the table repeats it
    learned = written(feats.join(known, "doc_id").groupBy("doc_id", "y").agg(F.min("x").alias("x")), "quality-learned")
    n = {r.y: r.n for r in learned.groupBy("y").agg(F.count(F.lit(1)).alias("n")).collect()}
    d = 2 * len(NAMES)
    if not n:
        return Ranker(np.zeros(d), np.ones(d), np.zeros(d), 0.0, threshold)
    mean, scale = _moments(learned)
    if len(n) < 2:
        return Ranker(mean, scale, np.zeros(d), 0.0, threshold)
    groups = _grouped(learned, n)

    def look(w: np.ndarray) -> np.ndarray:
        def update(state: np.ndarray | None, pdf: pd.DataFrame) -> np.ndarray:
            for sides in zip(pdf["good"], pdf["bad"], strict=True):
                one = pair_sums(*[standard(np.frombuffer(s, "<f8").reshape(-1, len(NAMES)), mean, scale) for s in sides], w)
                state = one if state is None else state + one
            return state

        return gathered(groups, update, np.add, ways=4, in_place=True)

    model = Ranker(mean, scale, newton(look, d, decay), 0.0, threshold)
    sent = spark.sparkContext.broadcast(model)

    def raw(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            yield pd.DataFrame({"s": sent.value.raw(np.stack(pdf["x"]))})

    scores = written(map_texts(learned.select("x"), raw, "s double", 10_000), "quality-raw")
    model.middle = float(np.mean([ranked(scores, at) for at in (n[0] - 1, n[0])]))
    for table in (learned, groups, scores):
        forget(table)
    return model


def _scores(model: Ranker, texts: list[str | None]) -> np.ndarray:
    return model.score(np.array([statistics(t) for t in texts])) if texts else np.empty(0)


def quality(docs: DataFrame, labels: DataFrame, threshold: float = 0.3) -> DataFrame:
    """doc_id, held_out, score, predicted for every row of docs.

    held_out marks ids whose crc32 is a multiple of 5, which are never learned
    from.  Null and empty texts have zero features and are scored like any other.
    Without labels of both kinds every score is the threshold.  Repeated rows are
    scored alike; an empty table gives no rows; other columns are left out.
    """
    feats = features(docs)
    sent = docs.sparkSession.sparkContext.broadcast(fitted(feats, labels, threshold))

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            p = sent.value.score(np.stack(pdf["x"]))
            yield pd.DataFrame({"doc_id": pdf["doc_id"].astype("Int64"), "held_out": pdf["held_out"], "score": p, "predicted": (p >= threshold).astype(np.int32)})

    return map_texts(feats, run, "doc_id long, held_out boolean, score double, predicted int", 10_000)


def accepted(docs: DataFrame, labels: DataFrame, threshold: float = 0.3) -> DataFrame:
    """The rows of docs that quality() predicts to be good, with all their columns."""
    feats = features(docs)
    sent = docs.sparkSession.sparkContext.broadcast(fitted(feats, labels, threshold))
    forget(feats)
    return filtered(docs, lambda texts: _scores(sent.value, texts) >= threshold)
