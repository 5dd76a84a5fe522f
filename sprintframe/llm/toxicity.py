"""Toxicity by a factorization machine over hashed terms.

Terms are words (lower-cased letters, digits and all beyond ASCII) and their
first 4 and 5 bytes, each hashed into 2**20 cells; a document is the set of its
terms.  The score is a logistic function of a bias, a weight for each term, and
the inner product of the factor vectors of each pair of terms, so a pair can
count for more than its two terms do.  Every term of the learning documents has
a weight and factors.  How far a weight may move grows with the term's own
evidence; how far its factors may move grows with the evidence of its strongest
pair, whatever the term tells alone.
"""

from __future__ import annotations

from functools import reduce

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import text_bytes
from .learning import crc_mod, labelled_sample, scored, sigmoid
from .textops import ALNUM, U64, mix64, pieces, powers, word_spans

CELLS = 20
#: bytes of the beginnings of words that are terms too
HEADS = (4, 5)


def terms(text: str | None) -> np.ndarray:
    """Sorted distinct cells of a text's terms."""
    return reduce(np.union1d, (_terms(x) for x in pieces(text_bytes(text), ALNUM)))


def _terms(raw: bytes) -> np.ndarray:
    b, starts, ends = word_spans(raw, ALNUM)
    if not len(starts):
        return np.empty(0, np.int64)
    lens = ends - starts
    first = np.cumsum(lens) - lens
    at = np.arange(first[-1] + lens[-1]) - np.repeat(first, lens)
    chars = ALNUM.value[b[ALNUM.member[b]]] * powers(int(lens.max()))[at]
    out = [mix64(np.add.reduceat(chars, first))]
    for n in HEADS:
        heads = np.add.reduceat(np.where(at < n, chars, U64(0)), first)[lens >= n]
        out.append(mix64(heads + U64(n)))
    return np.unique((np.concatenate(out) >> U64(64 - CELLS)).astype(np.int64))


class FactorizationMachine:
    """Weights of all cells met in training; a cell never met counts nothing."""

    def __init__(self, cells: np.ndarray, weights: np.ndarray, factors: np.ndarray, bias: float) -> None:
        self.weights, self.factors, self.bias = weights, factors, bias
        self.slot = np.zeros(1 << CELLS, np.int32)
        self.slot[cells] = np.arange(1, len(cells) + 1)

    def logit(self, x: np.ndarray) -> float:
        i = self.slot[x]
        i = i[i > 0] - 1
        v = self.factors[i]
        s = v.sum(0)
        return float(self.bias + self.weights[i].sum() + 0.5 * (s @ s - (v * v).sum()))


def trust(z: np.ndarray, even: float, power: float = 16) -> np.ndarray:
    """How far a parameter may move, from 0 to 1: a half where its evidence is `even` standard errors."""
    z = z**power
    return z / (z + even**power)


def single_evidence(rows: list[np.ndarray], y: np.ndarray, width: int) -> np.ndarray:
    """By how many standard errors each term's share differs between the labels."""
    n1, n0 = int((y == 1).sum()), int((y == 0).sum())
    if not n1 or not n0:
        return np.zeros(width)
    df1, df0 = (np.bincount(np.concatenate([d for d, z in zip(rows, y, strict=True) if z == k]), minlength=width) for k in (1, 0))
    share = (df1 + df0) / (n1 + n0)
    variance = share * (1 - share) * (1 / n1 + 1 / n0)
    return np.divide(np.abs(df1 / n1 - df0 / n0), np.sqrt(variance), out=np.zeros(width), where=variance > 0)


def pair_evidence(rows: list[np.ndarray], y: np.ndarray, p: np.ndarray, width: int, least: int = 30, widest: int = 1024, floor: float = 3.5) -> np.ndarray:
    """By how many standard errors labels y and shares p differ over the documents that hold a pair of terms: each term's strongest pair.

    It does not ask whether a term tells anything alone.  A document's variance is
    the larger of p (1 - p) and its squared error, so neither documents that are
    nearly sure nor a few wrong labels stand out.  Terms in fewer than
    `least` documents have no evidence, as no pair of theirs could stand out among
    so many; documents of more than `widest` other terms are left out here, as they
    hold nearly every pair.  Evidence below `floor` counts as none: terms whose
    documents could not reach it, were all errors of one sign in one pair, are not
    looked at.
    """
    out = np.zeros(width)
    if not rows:
        return out
    error = y - p
    spread = np.maximum(np.maximum(error * error, p * (1 - p)), 1e-9)
    part = error * error / spread
    # (sum e)^2 / sum s is at most sum e^2 / s, over any documents
    bound, df = np.zeros((2, width)), np.zeros(width, np.int64)
    for r, e, x in zip(rows, error, part, strict=True):
        bound[int(e > 0), r] += x
        df[r] += 1
    often = np.flatnonzero((df >= least) & (bound.max(0) >= floor * floor))
    slot = np.full(width, -1, np.int32)
    slot[often] = np.arange(len(often))
    known = [r[r >= 0] for r in (slot[d] for d in rows)]
    used = np.flatnonzero([1 < len(r) <= widest for r in known])
    if not len(used):
        return out
    some, error, spread = [known[i] for i in used], error[used], spread[used]
    lens = np.array([len(r) for r in some])
    flat, doc = np.concatenate(some), np.repeat(np.arange(len(some)), lens)
    holders = np.split(doc[np.argsort(flat, kind="stable")], np.cumsum(np.bincount(flat, minlength=len(often)))[:-1])
    for i, docs in enumerate(holders):
        if not len(docs):
            continue
        others = np.concatenate([some[d] for d in docs])
        total, square = (np.bincount(others, np.repeat(x[docs], lens[docs]), len(often)) for x in (error, spread))
        total[i] = 0
        best = np.sqrt((total * total / np.maximum(square, 1e-9)).max())
        out[often[i]] = best if best >= floor else 0.0
    return out


class _Fit:
    """Weights and factors before trust() scales them, and their Adagrad sums, of the terms that may move."""

    def __init__(self, rows: list[np.ndarray], y: np.ndarray, scale: np.ndarray, opened: np.ndarray, w: np.ndarray, v: np.ndarray, b: float, decay: float, rng: np.random.Generator) -> None:
        self.rows, self.y, self.scale, self.open, self.decay, self.rng = rows, y, scale, opened, decay, rng
        self.lens = np.array([len(r) for r in rows], np.int64)
        self.w, self.v, self.b = w, v, b
        self.gw, self.gv, self.gb = np.full(len(w), 1e-2), np.full(v.shape, 1e-4), 1e-2
        self.place = np.zeros(len(w), np.int64)

    def batch(self, pick: np.ndarray, rate: float) -> np.ndarray:
        """Shares of some documents, and with a rate one step on them."""
        ids, doc = np.concatenate([self.rows[i] for i in pick]), np.repeat(np.arange(len(pick)), self.lens[pick])
        met = np.zeros(len(self.place), bool)
        met[ids] = True
        seen = np.flatnonzero(met)
        self.place[seen] = np.arange(len(seen))
        back = self.place[ids]
        k = self.scale[seen]
        z = self.b + np.bincount(doc, (k * self.w[seen])[back], len(pick))
        # only terms whose factors are open take part in pairs
        part = np.flatnonzero(self.open[seen] > 0)
        if len(part):
            own = np.full(len(seen), -1, np.int64)
            own[part] = np.arange(len(part))
            at = own[back]
            among, whose = at[at >= 0], doc[at >= 0]
            opened = self.open[seen[part]]
            vi = opened * self.v[:, seen[part]]
            s = np.stack([np.bincount(whose, f[among], len(pick)) for f in vi])
            z += 0.5 * (s * s).sum(0) - np.bincount(whose, 0.5 * (vi * vi).sum(0)[among], len(pick))
        shares = sigmoid(z)
        if not rate:
            return shares
        step = (shares - self.y[pick]) / len(pick)
        down = np.bincount(back, step[doc], len(seen))
        dw = k * down + self.decay / 64 * self.w[seen]
        self.gw[seen] += dw * dw
        self.w[seen] -= rate * dw / np.sqrt(self.gw[seen])
        if len(part):
            f = seen[part]
            dv = opened * (np.stack([np.bincount(among, g[whose], len(part)) for g in step * s]) - down[part] * vi) + self.decay / 64 * self.v[:, f]
            self.gv[:, f] += dv * dv
            self.v[:, f] -= rate * dv / np.sqrt(self.gv[:, f])
        db = step.sum()
        self.gb += db * db
        self.b -= rate * db / np.sqrt(self.gb)
        return shares

    def epochs(self, n: int, rate: float) -> None:
        for _ in range(n):
            order = self.rng.permutation(len(self.rows))
            for lo in range(0, len(order), 64):
                self.batch(order[lo : lo + 64], rate)

    def shares(self) -> np.ndarray:
        return np.concatenate([self.batch(np.arange(lo, min(lo + 64, len(self.rows))), 0.0) for lo in range(0, len(self.rows), 64)])


def train(docs: list[np.ndarray], y: np.ndarray, prior: float, rank: int = 4, epochs: int = 25, rate: float = 0.1, decay: float = 2e-3, seed: int = 0) -> FactorizationMachine:
    """Fits by Adagrad over minibatches; prior: share of label 1 among all labelled documents, for the bias.

    First weights alone; then factors, of the terms whose pairs stand out in what
    weights leave, together with weights.  Where trust() is next to nothing (1e-4
    for weights, 1e-3 for factors), nothing is fitted and 0 stays.
    """
    kept = [(d, z) for d, z in zip(docs, y, strict=True) if len(d)]
    cells = np.unique(np.concatenate([d for d, _ in kept])) if kept else np.empty(0, np.int64)
    slot = np.zeros(1 << CELLS, np.int32)
    slot[cells] = np.arange(len(cells))
    rows, labels, rng = [slot[d] for d, _ in kept], np.array([z for _, z in kept], np.int64), np.random.default_rng(seed)
    scale, opened = trust(single_evidence(rows, labels, len(cells)), 3.5), np.zeros(len(cells))
    w, v, b = np.zeros(len(cells)), rng.normal(0, 0.3, (rank, len(cells))), 0.0
    scale[scale < 1e-4] = 0
    for pairs in (False, True) if kept else ():
        if pairs:
            opened = trust(pair_evidence(rows, labels, shares, len(cells)), 6.0)  # of the first turn
            opened[opened < 1e-3] = 0
        live = np.flatnonzero((scale > 0) | (opened > 0))
        at = np.full(len(cells), -1, np.int32)
        at[live] = np.arange(len(live))
        fit = _Fit([x[x >= 0] for x in (at[r] for r in rows)], labels, scale[live], opened[live], w[live], v[:, live], b, decay, rng)
        fit.epochs(epochs, rate)
        w[live], v[:, live], b, shares = fit.w, fit.v, fit.b, fit.shares()
    if len(y) and 0 < y.mean() < 1 and 0 < prior < 1:
        b += np.log(prior / (1 - prior)) - np.log(y.mean() / (1 - y.mean()))
    return FactorizationMachine(cells, scale * w, (opened * v).T.copy(), float(b))


def toxicity(docs: DataFrame, labels: DataFrame, bound: int = 6000, threshold: float = 0.5, miss_cost: float = 3.0) -> DataFrame:
    """doc_id, held_out, score, predicted for every row of docs; learned from labels.toxic.

    At most `bound` labelled documents are learned from, none whose id's crc32 is
    a multiple of 5 (held_out).  A toxic document that is missed counts as much as
    miss_cost false alarms: the odds that are scored are those of the model times
    miss_cost.  Null and empty texts have no terms and get the bias's score.
    Without labels every score is 0.5; with labels of one kind no term tells
    anything and all texts get the bias's score.  Repeated rows are scored alike;
    an empty table gives no rows; other columns are left out.
    """
    known = labels.select("doc_id", F.col("toxic").cast("int").alias("y"))
    x, y, counts = labelled_sample(docs, known, crc_mod(5) != 0, bound, lambda t: terms(t).tolist(), "array<int>")
    total = sum(counts.values())
    model = train([np.asarray(r, np.int32) for r in x], y, counts.get(1, 0) / total if total else 0.5)
    if len(x):
        model.bias += float(np.log(miss_cost))
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def score(texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
        p = sigmoid([sent.value.logit(terms(t)) for t in texts]) if texts else np.empty(0)
        return p, (p >= threshold).astype(np.int32)

    return scored(docs, score, crc_mod(5) == 0, "score double, predicted int")
