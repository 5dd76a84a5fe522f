"""Mixture-controlled packing: deficit round-robin over source queues, in closed form.

Every source is a queue of tokens.  In each round (the tokens of one window) a
queue earns credit in its target proportion and, once the credit it carries
reaches a grain, hands over whole grains; what it does not spend is its deficit
for later rounds.  Rounds are laid end to end and cut into windows, so all
windows but the last are full.

A queue's credit after r rounds is a product, so the round in which any token
leaves, and the place of that token in the stream, follow from its position in
its queue by integer arithmetic.  Positions are prefix sums over partitions;
no task walks the rounds, and deficits cross windows and partitions exactly.
"""

from __future__ import annotations

import json
import re
import unicodedata
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import map_texts, written

END_ID = 2
#: credit is kept in units of 2**-16 token
UNIT = 1 << 16
#: rows of the table of queue positions that may be broadcast
BROADCAST_ROWS = 100_000


def public_vocabulary(name: str = "word_bpe_49k.json") -> str:
    """Path of an installed public tokenizer file."""
    from sprintframe import _tokenizer_assets

    return _tokenizer_assets.path(name)


#: Texts that the fast path takes: white space and printable characters of the first 256 code points.
NARROW = re.compile("[\t-\r -~\xa1-\xff]*")
BLANK = re.compile("[ \n]")
SPACE, LETTER, NUMBER, OTHER = range(4)


def _classes(chars: str) -> np.ndarray:
    """Class of each character, as the file's pre-tokenizer sees it."""
    kinds = [unicodedata.category(c)[0] for c in chars]
    return np.array([SPACE if c in "\t\n\v\f\r " else LETTER if k == "L" else NUMBER if k == "N" else OTHER for c, k in zip(chars, kinds, strict=True)], np.int8)


class Encoder:
    """Ids of whole texts by a tokenizers file, as little-endian unsigned 32-bit bytes.

    A lower-casing byte-level file with word ends gets a fast path for texts of
    the first 256 code points: numpy finds the pre-tokens, and a byte-pair engine
    merges them, with a byte that no lower-cased text holds as the word end.  The
    engine joins any two neighbours whose bytes form a token, not only the listed
    pair.  Both give the same ids if every token has one listed pair and the file's
    model turns the token's own text into that token alone: merges inside a span
    do not depend on what is around it until one crosses its ends, so neighbours
    that span a token can only be its listed pair.  Both conditions are checked
    when the file is loaded; where they fail, and for all other texts and texts
    that hold a special token's string, the tokenizer itself is used.
    """

    def __init__(self, path: str) -> None:
        from tokenizers import Tokenizer

        self.whole = Tokenizer.from_file(path)
        self.specials = [t.content for t in self.whole.get_added_tokens_decoder().values()]
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        self.engine = None
        kinds = [x["type"] for x in (spec.get("normalizer") or {}).get("normalizers", [])]
        pre = spec.get("pre_tokenizer") or {}
        split = [x.get("pattern", {}).get("Regex") for x in pre.get("pretokenizers", [])][:1]
        known = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
        if kinds == ["NFC", "Replace", "Lowercase"] and split == [known] and spec["model"].get("end_of_word_suffix"):
            self._fast(spec["model"])

    def _fast(self, model: dict) -> None:
        import tiktoken

        end = model["end_of_word_suffix"]
        # byte-level letters: printable bytes stand for themselves, the rest for code points from 256 on
        plain = {*range(33, 127), *range(161, 173), *range(174, 256)}
        other = iter(range(256, 512))
        byte = {(chr(b) if b in plain else chr(next(other))): b for b in range(256)}
        raw = lambda t: bytes(byte[c] for c in t.removesuffix(end)) + (b"A" if t.endswith(end) else b"")
        pairs = [m.split(" ") if isinstance(m, str) else m for m in model["merges"]]
        joined = ["".join(m) for m in pairs]
        tokens = {raw(t): i for t, i in model["vocab"].items() if t not in self.specials}
        alone = [self.whole.model.tokenize(t.removesuffix(end)) for t in joined if t.endswith(end)]
        if len(set(joined)) != len(joined) or any(len(x) != 1 for x in alone) or not self._inner_tokens_reached(pairs, joined, end):
            return
        # single bytes, then bytes with a word end, which are symbols of their own from the start, then merges in order
        order = [bytes([b]) for b in range(256)] + [bytes([b]) + b"A" for b in range(256)] + [raw(t) for t in joined]
        ranks = {t: n for n, t in enumerate(dict.fromkeys(order))}
        self.ids = np.array([tokens.get(t, 0) for t in ranks], "<u4")
        self.is_end = np.array([t.endswith(b"A") and len(t) > 1 for t in ranks])
        self.engine = tiktoken.Encoding("pairs", pat_str="[^ ]+", mergeable_ranks=ranks, special_tokens={})
        self.ascii = np.full(256, OTHER, np.int8)
        self.ascii[:128] = _classes("".join(map(chr, range(128))))
        self.wide = _classes("".join(map(chr, range(128, 256))))

    @staticmethod
    def _inner_tokens_reached(pairs: list, joined: list[str], end: str) -> bool:
        """Whether lowest-rank merging turns the symbols of each token without word end into that token."""
        rank = {tuple(m): n for n, m in enumerate(pairs)}
        for token in joined:
            if token.endswith(end):
                continue
            parts = list(token)
            while len(parts) > 1:
                best = min((rank.get((a, b), len(rank)), i) for i, (a, b) in enumerate(zip(parts, parts[1:])))
                if best[0] == len(rank):
                    return False
                parts[best[1] : best[1] + 2] = ["".join(parts[best[1] : best[1] + 2])]
        return True

    def _through(self, texts: list[str]) -> list[bytes]:
        return [np.array(e.ids, "<u4").tobytes() for e in self.whole.encode_batch(texts, add_special_tokens=False)]

    def _narrow(self, texts: list[str]) -> list[bytes]:
        raws = [t.lower().encode() for t in texts]
        b = np.frombuffer(b"\n".join(raws) + b"\n", np.uint8)
        kind = self.ascii[b]
        lead = np.flatnonzero(b >= 0xC2)  # of two-byte characters
        kind[lead] = kind[lead + 1] = self.wide[(b[lead].astype(np.int64) - 0xC2) * 64 + b[lead + 1] - 0x80]
        head = (b & 0xC0) != 0x80
        start = (kind != SPACE) & head
        start[1:] &= (kind[1:] != kind[:-1]) | (kind[1:] == NUMBER)
        for i in np.flatnonzero((b == 39) & start):  # contractions; the text ends with a line end
            two = bytes(b[i + 1 : i + 3])
            n = 2 if two[:1] in (b"s", b"t", b"m", b"d") else 3 if two in (b"re", b"ve", b"ll") else 0
            if n:
                start[i + 1] = False
                start[i + n] = kind[i + n] != SPACE
        keep = kind != SPACE
        pieces = int(start.sum())
        ends = np.cumsum([len(r) + 1 for r in raws])
        many = np.cumsum(start)[ends - 1]
        if not pieces:
            return [b""] * len(texts)
        # the bytes of the pieces, each followed by the word end and a blank
        out = np.full(int(keep.sum()) + 2 * pieces, 32, np.uint8)
        at = (np.cumsum(keep) + 2 * np.cumsum(start) - 3)[keep]
        out[at] = b[keep]
        out[np.r_[at[start[keep]][1:] - 2, len(out) - 2]] = 65
        found = self.engine.encode_to_numpy(out.tobytes().decode(), disallowed_special=())
        stops = np.r_[0, 4 * (np.flatnonzero(self.is_end[found]) + 1)][many].tolist()
        ids = self.ids[found].tobytes()
        return [ids[x:y] for x, y in zip([0, *stops], stops)]

    def encode(self, texts: list[str | None]) -> list[bytes]:
        """Ids of each text.  A very long one is cut at blanks, which no token spans, so memory does not follow it."""
        out = []
        for text in texts:
            if isinstance(text, str) and len(text) > LONG and not any(s in text for s in self.specials):
                out.append(b"".join(self._some([x])[0] for x in _cut_at_blanks(text)))
            else:
                out.append(None)
        rest = [i for i, x in enumerate(out) if x is None]
        for i, ids in zip(rest, self._some([texts[i] for i in rest]), strict=True):
            out[i] = ids
        return out

    def _some(self, texts: list[str | None]) -> list[bytes]:
        fast, slow = [], []
        for i, t in enumerate(texts):
            if isinstance(t, str) and t:
                (fast if self.engine and NARROW.fullmatch(t) and not any(s in t for s in self.specials) else slow).append(i)
        out = [b""] * len(texts)
        for at, how in ((fast, self._narrow), (slow, self._through)):
            for i, ids in zip(at, how([texts[i] for i in at]) if at else [], strict=True):
                out[i] = ids
        return out


#: characters that are encoded at once
LONG = 1 << 19


def _cut_at_blanks(text: str) -> Iterator[str]:
    at = 0
    while len(text) - at > LONG:
        found = BLANK.search(text, at + LONG)
        if not found:
            break
        yield text[at : found.start()]
        at = found.start()
    yield text[at:]


_encoders: dict[str, Encoder] = {}


def encoder(path: str) -> Encoder:
    """This process's encoder for a file; it serves all tasks of a worker."""
    if path not in _encoders:
        _encoders[path] = Encoder(path)
    return _encoders[path]


def _tokens(path: str, end_id: int):
    end = np.array([end_id], "<u4").tobytes()

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        from pyspark import TaskContext

        part, upto = TaskContext.get().partitionId(), {}
        for pdf in batches:
            ids = [x + end for x in encoder(path).encode(pdf["text"].to_list())]
            n = np.array([len(x) // 4 for x in ids], np.int64)
            start = np.empty(len(ids), np.int64)
            for i, (source, m) in enumerate(zip(pdf["source"], n, strict=True)):
                start[i] = upto.get(source, 0)
                upto[source] = start[i] + m
            yield pd.DataFrame({"doc_id": pdf["doc_id"], "source": pdf["source"], "part": np.full(len(ids), part, np.int32), "at": start, "n": n, "ids": ids})

    return run


def schedule(totals: list[int], window: int, grain: int, weights: list[float] | None = None) -> dict[str, np.ndarray]:
    """Tier, credit a round and first credit of each queue, in units; weights: target proportions, by default those of the totals.

    Queues without a weight are the second tier: they follow when the first is
    handed over, in the proportions of their totals.
    """
    n = np.array(totals, np.int64)
    share = np.array(totals if weights is None else weights, np.float64)
    tier = (share <= 0).astype(np.int64)
    share = np.where(tier, n, share)
    for k in (0, 1):
        share[tier == k] /= max(share[tier == k].sum(), 1e-300)
    credit = np.maximum(1, np.floor(share * window * UNIT)).astype(np.int64)
    # first credits are spread over a grain, so that queues of equal share do not all pay out in the same round
    first = np.floor(np.modf(np.arange(len(n)) * 0.6180339887498949)[0] * grain * UNIT).astype(np.int64)
    return {"n": n, "tier": tier, "credit": credit, "first": first, "grain": np.int64(grain)}


def handed(plan: dict[str, np.ndarray], rounds: np.ndarray) -> np.ndarray:
    """Tokens that each queue (columns) has handed over after so many rounds (rows)."""
    unit = plan["grain"] * UNIT
    # no queue earns beyond its last round, so products stay near its own tokens
    done = -(-(-(-plan["n"] // plan["grain"]) * unit) // plan["credit"])
    grains = (np.minimum(rounds[:, None], done) * plan["credit"] + plan["first"]) // unit
    return np.minimum(plan["n"], grains * plan["grain"])


def stream_positions(plan: dict[str, np.ndarray], queue: np.ndarray, x: np.ndarray) -> np.ndarray:
    """Place in the stream of the token at position x of its queue."""
    need = (x // plan["grain"] + 1) * (plan["grain"] * UNIT) - plan["first"][queue]
    r = np.maximum(0, -(-need // plan["credit"][queue]) - 1)
    before, after = handed(plan, r), handed(plan, r + 1)
    own = before[np.arange(len(x)), queue]
    ahead = plan["tier"] - plan["tier"][queue][:, None]
    before, after = (np.where(ahead == 0, h, np.where(ahead < 0, plan["n"], 0)) for h in (before, after))
    earlier = np.arange(len(plan["n"])) < queue[:, None]
    return before.sum(1) + ((after - before) * earlier).sum(1) + x - own


def grains_of(x0: np.ndarray, n: np.ndarray, grain: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Row number, first position and end of the parts, grain by grain, of documents that begin at x0 and have n > 0 tokens."""
    first, last = x0 // grain, (x0 + n - 1) // grain
    many = last - first + 1
    row = np.repeat(np.arange(len(n)), many)
    j = np.arange(many.sum()) - np.repeat(np.cumsum(many) - many, many) + first[row]
    return row, np.maximum(j * grain, x0[row]), np.minimum((j + 1) * grain, (x0 + n)[row])


def pieces_of(plan: dict[str, np.ndarray], queue: np.ndarray, x0: np.ndarray, n: np.ndarray, window: int) -> tuple[np.ndarray, ...]:
    """Row number, start, length and stream position of the pieces of documents that begin at x0 and have n > 0 tokens."""
    row, lo, hi = grains_of(x0, n, int(plan["grain"]))
    return cut_at_windows(row, lo, hi, stream_positions(plan, queue[row], lo), x0, window)


def cut_at_windows(row: np.ndarray, lo: np.ndarray, hi: np.ndarray, g: np.ndarray, x0: np.ndarray, window: int) -> tuple[np.ndarray, ...]:
    """The pieces of parts lo..hi whose places in the stream are g."""
    # grains that follow each other in the stream are one run; runs are then cut at windows
    fresh = np.r_[True, (row[1:] != row[:-1]) | (g[1:] != g[:-1] + (hi - lo)[:-1])]
    at = np.flatnonzero(fresh)
    row, start, g, length = row[at], (lo - x0[row])[at], g[at], np.add.reduceat(hi - lo, at)
    many = (g + length - 1) // window - g // window + 1
    piece = np.repeat(np.arange(len(g)), many)
    k = np.arange(many.sum()) - np.repeat(np.cumsum(many) - many, many) + (g // window)[piece]
    a, b = np.maximum(k * window, g[piece]), np.minimum((k + 1) * window, (g + length)[piece])
    return row[piece], start[piece] + a - g[piece], b - a, a


def _cut(sent: object | None, window: int, grain: int):
    """Cuts by the plan sent to the tasks, or without one by the places of a document's grains in column `places`."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            n, x0, ids = pdf["n"].to_numpy(np.int64), (pdf["base"] + pdf["at"]).to_numpy(np.int64), pdf["ids"].to_list()
            if sent is not None:
                row, start, length, g = pieces_of(sent.value, pdf["queue"].to_numpy(np.int64), x0, n, window)
            else:
                row, lo, hi = grains_of(x0, n, grain)
                places = np.concatenate([np.asarray(p, np.int64) for p in pdf["places"]])
                row, start, length, g = cut_at_windows(row, lo, hi, places + lo % grain, x0, window)
            yield pd.DataFrame({
                "doc_id": pdf["doc_id"].array[row], "start": start, "length": length, "ids": [ids[r][4 * s : 4 * (s + m)] for r, s, m in zip(row.tolist(), start.tolist(), length.tolist(), strict=True)],
                "doc_tokens": n[row], "sequence_id": g // window, "offset": g % window,
            })

    return run


def grain_places(by_source: DataFrame, window: int, grain: int, mixture: dict[str, float] | None) -> DataFrame:
    """source, j, place: where grain j of a source begins in the stream, for any number of sources.

    The order is that of the closed form: tiers, rounds, sources.  A source's first
    credit follows from its name.
    """
    spark = by_source.sparkSession
    weight = F.col("tokens").cast("double")
    if mixture is not None:
        named = spark.createDataFrame([(s, float(w)) for s, w in mixture.items() if w > 0], "source string, weight double")
        by_source, weight = by_source.join(named, "source", "left"), F.col("weight")
    queues = by_source.withColumn("tier", F.when(weight > 0, 0).otherwise(1)).withColumn("share", F.when(weight > 0, weight).otherwise(F.col("tokens").cast("double")))
    sums = spark.createDataFrame([(r.tier, r.s) for r in queues.groupBy("tier").agg(F.sum("share").alias("s")).collect()], "tier int, s double")
    credit = F.greatest(F.lit(1), F.floor(F.col("share") / F.col("s") * window * UNIT)).cast("long")
    queues = queues.join(F.broadcast(sums), "tier").select("source", "tokens", "tier", credit.alias("credit"), F.pmod(F.xxhash64("source"), F.lit(grain * UNIT)).alias("first"))
    # a source's grains are listed 4 096 at a time, so a large one fills no task
    blocks = queues.select("*", F.explode(F.expr(f"sequence(0L, (tokens - 1) div {grain * 4096})")).alias("block")).repartition("source", "block")
    grains = blocks.select("*", F.explode(F.expr(f"sequence(block * 4096, least(block * 4096 + 4095, (tokens - 1) div {grain}))")).alias("j"))
    turn = F.expr(f"greatest(0L, ((j + 1) * {grain * UNIT}L - first + credit - 1) div credit - 1)")
    order = ["tier", "turn", "source", "j"]
    ranged = grains.select("source", "j", "tier", turn.alias("turn"), F.expr(f"least({grain}L, tokens - j * {grain})").alias("m")).repartitionByRange(*order)
    ranged = written(ranged.withColumn("range", F.spark_partition_id()), "pack-grains")
    upto, base = 0, []
    for r in sorted(ranged.groupBy("range").agg(F.sum("m").alias("m")).collect()):  # one row a partition
        base.append((r["range"], upto))
        upto += r.m
    before = F.sum("m").over(Window.partitionBy("range").orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)) - F.col("m")
    return ranged.withColumn("place", before).join(F.broadcast(spark.createDataFrame(base, "range int, upto long")), "range").select("source", "j", (F.col("place") + F.col("upto")).alias("place"))


def packed(docs: DataFrame, tokenizer: str, window: int = 4096, grain: int = 256, mixture: dict[str, float] | None = None, end_id: int = END_ID, own_queues: int = 512) -> DataFrame:
    """Pieces of all documents: doc_id, start, length, ids (unsigned 32-bit little-endian), doc_tokens, sequence_id, offset.

    A document's tokens are those of its text (null: none) and end_id; each token
    lies in one piece.  Sequences have `window` tokens but for the last.  mixture
    gives target proportions by source, by default those of all tokens; a null
    source counts as the empty one, and sources without a target follow at the end
    of the stream in the proportions of their tokens.  Each source has a queue of
    its own: the plan of up to own_queues is sent to the tasks, that of more is a
    table that documents are joined with.  Repeated rows are documents of their
    own; an empty table gives no rows; other columns are left out.
    """
    spark = docs.sparkSession
    slim = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", F.coalesce(F.col("source").cast("string"), F.lit("")).alias("source"))
    schema = "doc_id long, source string, part int, at long, n long, ids binary"
    # positions count within a partition's rows of a source, so they are fixed by writing them
    tokens = written(map_texts(slim, _tokens(tokenizer, end_id), schema, 200), "pack-tokens")
    sums = tokens.groupBy("source", "part").agg(F.sum("n").alias("tokens"))
    by_source = sums.groupBy("source").agg(F.sum("tokens").alias("tokens"))
    own = by_source.orderBy(F.desc("tokens"), "source").limit(own_queues + 1).collect()
    before = Window.partitionBy("source").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    bases = sums.select("source", "part", F.coalesce(F.sum("tokens").over(before), F.lit(0)).alias("base"))
    if bases.count() <= BROADCAST_ROWS:  # else the join deals tokens out by source and part
        bases = F.broadcast(bases)
    based = tokens.join(bases, ["source", "part"])
    out = "doc_id long, start long, length long, ids binary, doc_tokens long, sequence_id long, offset long"
    if len(own) > own_queues:
        where = based.select("source", "part", "at", F.explode(F.expr(f"sequence((base + at) div {grain}, (base + at + n - 1) div {grain})")).alias("j")).join(grain_places(by_source, window, grain, mixture), ["source", "j"])
        # source, part and at are a document's key, as each has a token at least
        where = where.groupBy("source", "part", "at").agg(F.sort_array(F.collect_list(F.struct("j", "place"))).getField("place").alias("places"))
        return map_texts(based.join(where, ["source", "part", "at"]).select("doc_id", "base", "at", "n", "ids", "places"), _cut(None, window, grain), out)
    plan = schedule([r.tokens for r in own], window, grain, None if mixture is None else [mixture.get(r.source, 0.0) for r in own])
    queues = spark.createDataFrame([(r.source, i) for i, r in enumerate(own)], "source string, queue long")
    pieces = based.join(F.broadcast(queues), "source").select("doc_id", "queue", "base", "at", "n", "ids")
    return map_texts(pieces, _cut(spark.sparkContext.broadcast(plan), window, grain), out)


def digest(pieces: DataFrame) -> DataFrame:
    return pieces.select("doc_id", "start", "length", F.crc32("ids").alias("ids_crc32"), "doc_tokens", "sequence_id", "offset")
