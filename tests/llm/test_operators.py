"""The ten operators against brute force on small tables, with nulls, empty and long texts, ties, repeated rows and clashing columns."""

import hashlib
import random
import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from sprintframe.llm import chat, common, components, decontaminate, jaccard, langid, packing, quality, sharding, textops, topk, toxicity, urlfilter
from sprintframe.llm.common import bitmap

from ..oracle import connect, same

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def docs_of(spark, texts, first=0):
    return spark.createDataFrame([(first + i, t, "en", f"s{i % 3}", len(t or "")) for i, t in enumerate(texts)], DOCS)


def words(rng, n, pool=400):
    return " ".join(f"w{rng.randrange(pool)}" for _ in range(n))


@pytest.fixture(scope="module")
def odd(spark):
    """Null, empty, blank, long and repeated texts, a null id, a repeated row, and columns that operators use inside."""
    rng = random.Random(0)
    long = words(rng, 30_000)
    rows = [(1, None), (2, ""), (3, " \n\t "), (4, long), (5, long), (6, "été über 中文 don't"), (7, "a b c d e f"), (7, "a b c d e f"), (None, "lone row of text"), (8, "日本語"), (9, "12 34 !!")]
    df = spark.createDataFrame([(i, t, "en", None if i == 1 else "s", 0) for i, t in rows], DOCS)
    return df.withColumns({"u": F.lit(1), "n": F.lit(2), "cls": F.lit(3), "queue": F.lit("q"), "h": F.lit(0), "range": F.lit(5), "own": F.lit(6)})


# ---- words --------------------------------------------------------------------------------------------------------


def test_word_hashes_follow_words():
    rng = random.Random(1)
    for _ in range(300):
        raw = "".join(rng.choice("aAbZ09 .\n\t'é中-\x0b\x00") for _ in range(rng.randrange(60))).encode()
        for kind, pattern in ((textops.BLANK_SEPARATED, rb"[^\x20\x09-\x0d]+"), (textops.ALNUM, rb"[0-9a-z\x80-\xff]+")):
            want = re.findall(pattern, raw.lower())
            got = textops.word_hashes(raw, kind)
            assert len(got) == len(want)
            seen = {}
            for h, w in zip(got.tolist(), want, strict=True):
                assert seen.setdefault(h, w) == w
            assert len(set(got.tolist())) == len(set(want))


def test_shingles_of_short_texts():
    assert len(textops.shingle_set(None)) == len(textops.shingle_set("  ")) == 0
    assert len(textops.shingle_set("a b")) == 1 and len(textops.shingle_set("a b c d e f")) == 2
    assert textops.shingle_set("A b").tolist() == textops.shingle_set("a B").tolist()


def test_long_texts_piece_by_piece(monkeypatch):
    rng = random.Random(8)
    text = "".join(rng.choice("ab é.\n中") for _ in range(4000)) + "x" * 9000 + " end"
    raw = text.encode()
    whole = [textops.word_hashes(raw, k).tolist() for k in (textops.ALNUM, textops.BLANK_SEPARATED)], toxicity.terms(text).tolist(), packing.encoder(packing.public_vocabulary()).encode([text])
    monkeypatch.setattr(textops, "PIECE", 97)
    monkeypatch.setattr(packing, "LONG", 113)
    assert b"".join(textops.pieces(raw, textops.ALNUM)) == raw and "".join(packing._cut_at_blanks(text)) == text
    parts = [textops.word_hashes(raw, k).tolist() for k in (textops.ALNUM, textops.BLANK_SEPARATED)], toxicity.terms(text).tolist(), packing.encoder(packing.public_vocabulary()).encode([text])
    assert parts == whole


# ---- 1 url filter -------------------------------------------------------------------------------------------------


def brute_judge(url, rules):
    m = re.match(r"(?s)^.*?://([^/?#]*)([^?#]*)", url or "")
    host, path = (m[1], m[2]) if m else ("", "")
    host = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in host)
    fits = [(len(r), len(h), r, v) for r, h, p, v in rules if ("." + host).endswith("." + h) and path.startswith(p)]
    best = max(fits, default=None)
    return host, path, best and best[2], best[3] if best else "allow"


def test_url_filter_brute(spark):
    rng = random.Random(2)
    labels, segs = ["a", "b", "net", "org", "x-y"], ["", "/", "/en", "/en/", "/en/1", "/de/x"]
    host = lambda: ".".join(rng.choice(labels) for _ in range(rng.randint(1, 4)))
    rules = list({(h + p): (h + p, h, p, rng.choice(["block", "allow"])) for h, p in ((host(), rng.choice(segs)) for _ in range(60))}.values())
    urls = [f"{rng.choice(['http', 'HTTPS', ''])}://{host().upper() if rng.random() < 0.2 else host()}{rng.choice(segs)}{rng.choice(['', '?q=1', '#t'])}" for _ in range(600)]
    urls += [None, "", "no scheme/", "http://", "://net", "http://a.net/en/1"] * 3
    pages = spark.createDataFrame([(i // 2, u, "x") for i, u in enumerate(urls)], "page_id long, url string, host string")
    got = urlfilter.judge(pages, spark.createDataFrame(rules, "rule string, host string, path string, verdict string"), ranges=7, per_range=4)
    want = sorted([(i // 2, *brute_judge(u, rules)) for i, u in enumerate(urls)], key=repr)
    assert sorted([(r.page_id, r.host, r.path, r.rule, r.verdict) for r in got.collect()], key=repr) == want


def test_url_filter_of_nothing(spark):
    none = spark.createDataFrame([], "page_id long, url string")
    assert urlfilter.judge(none, urlfilter.rules_frame(spark)).count() == 0
    one = spark.createDataFrame([(1, "http://a.net/")], "page_id long, url string")
    assert urlfilter.judge(one, urlfilter.rules_frame(spark, "")).first().verdict == "allow"


# ---- 2 packing ----------------------------------------------------------------------------------------------------


def plain_ids():
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(packing.public_vocabulary())
    return lambda t: np.array([*tok.encode(t or "", add_special_tokens=False).ids, 2], "<u4").tobytes()


def check_pieces(rows, docs, window):
    ids = plain_ids()
    pieces, seqs = {}, {}
    for r in rows:
        pieces.setdefault(r.doc_id, []).append(r)
        seqs.setdefault(r.sequence_id, []).append(r)
    for i, texts in docs.items():
        got = sorted((r.start, bytes(r.ids)) for r in pieces[i])
        want = [ids(t) for t in texts]
        assert sum(len(b) for _, b in got) == sum(map(len, want))
        if len(texts) == 1:
            assert b"".join(b for _, b in got) == want[0]
        assert {r.doc_tokens for r in pieces[i]} <= {len(w) // 4 for w in want}
    for n, rs in seqs.items():
        at = 0
        for r in sorted(rs, key=lambda r: r.offset):
            assert r.offset == at and r.length > 0
            at += r.length
        assert at == window or n == max(seqs)


def test_packing(spark, odd):
    rows = packing.packed(odd, packing.public_vocabulary(), window=256, grain=32).collect()
    docs = {}
    for r in odd.collect():
        docs.setdefault(r.doc_id, []).append(r.text)
    check_pieces(rows, docs, 256)


def test_packing_mixture(spark):
    rng = random.Random(3)
    df = docs_of(spark, [words(rng, 200) for _ in range(60)]).repartition(3)
    rows = packing.packed(df, packing.public_vocabulary(), window=512, grain=64, mixture={"s0": 0.5, "s1": 0.25, "s2": 0.25}).collect()
    check_pieces(rows, {r.doc_id: [r.text] for r in df.collect()}, 512)
    head = [r for r in rows if r.sequence_id < 8]
    share = sum(r.length for r in head if r.doc_id % 3 == 0) / sum(r.length for r in head)
    assert 0.42 < share < 0.58
    assert packing.packed(docs_of(spark, []), packing.public_vocabulary()).count() == 0


@pytest.mark.parametrize("own_queues", [512, 2])
def test_packing_of_many_sources(spark, own_queues):
    """Small sources beyond own_queues have targets too, and sources without one come last."""
    rng = random.Random(5)
    rows = [(i, words(rng, 200), "large") for i in range(30)] + [(30 + i, words(rng, 200), f"small{i % 4}") for i in range(40)]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string").repartition(3)
    got = packing.packed(df, packing.public_vocabulary(), window=512, grain=64, mixture={"small1": 0.75, "small2": 0.25}, own_queues=own_queues).collect()
    check_pieces(got, {r[0]: [r[1]] for r in rows}, 512)
    source = {r[0]: r[2] for r in rows}
    head = [r for r in got if r.sequence_id < 4]
    assert {source[r.doc_id] for r in head} == {"small1", "small2"}
    assert 0.68 < sum(r.length for r in head if source[r.doc_id] == "small1") / sum(r.length for r in head) < 0.82
    named = [r.sequence_id * 512 + r.offset for r in got if source[r.doc_id] in ("small1", "small2")]
    assert max(named) < min(r.sequence_id * 512 + r.offset for r in got if source[r.doc_id] not in ("small1", "small2"))
    even = packing.packed(df, packing.public_vocabulary(), window=512, grain=64, own_queues=own_queues).collect()
    check_pieces(even, {r[0]: [r[1]] for r in rows}, 512)
    half = [r for r in even if r.sequence_id < max(r.sequence_id for r in even) / 2]
    assert 0.33 < sum(r.length for r in half if source[r.doc_id] == "large") / sum(r.length for r in half) < 0.53


def test_packing_schedule_of_unequal_targets_does_not_overflow():
    plan = packing.schedule([10**9, 10**9], 4096, 256, [1.0, 1e-12])
    assert packing.stream_positions(plan, np.array([0, 1]), np.array([10**9 - 1, 10**9 - 1]))[1] == 2 * 10**9 - 1


def test_packing_schedule_is_a_permutation():
    rng = np.random.default_rng(0)
    for _ in range(20):
        totals = rng.integers(0, 3000, rng.integers(1, 9)).tolist()
        plan = packing.schedule(totals, 256, int(rng.choice([1, 16, 100])), None if rng.random() < 0.5 else rng.random(len(totals)).tolist())
        at = [packing.stream_positions(plan, np.full(n, s), np.arange(n)) for s, n in enumerate(totals) if n]
        assert sorted(np.concatenate(at).tolist() if at else []) == list(range(sum(totals)))


def test_encoder_equals_tokenizer():
    rng = random.Random(4)
    e = packing.encoder(packing.public_vocabulary())
    assert e.engine is not None
    chars = "abcXYZ'sSré ÀÉÖß\xb5\xaa²½0123 .,!?#\n\t\r\xa0\x85\xad\x01​́İΣσς中文😀’'LL're<|>"
    texts = ["".join(rng.choice(chars) for _ in range(rng.randint(0, 60))) for _ in range(4000)] + ["<|endoftext|> a", "", None]
    assert e.encode(texts) == [e._through([t])[0] if t else b"" for t in texts]


# ---- 3 decontamination --------------------------------------------------------------------------------------------


def brute_hits(texts, items):
    cut = lambda t: re.findall(rb"[0-9a-z\x80-\xff]+", (t or "").encode().lower())
    wins = {}
    for i, t in items:
        w = cut(t)
        k = min(13, len(w))
        for j in range(len(w) - k + 1 if k else 0):
            wins.setdefault(tuple(w[j : j + k]), set()).add(i)
    out = []
    for i, t in texts:
        w = cut(t)
        hit, found = np.zeros(len(w), bool), set()
        for k in {len(x) for x in wins}:
            for j in range(len(w) - k + 1):
                if x := wins.get(tuple(w[j : j + k])):
                    hit[j : j + k] = True
                    found |= x
        n = int(hit.sum())
        out.append((i, len(w), n, len(found), hashlib.sha256(",".join(sorted(map(str, found))).encode()).hexdigest(), n > 0 and 20 * n >= len(w)))
    return sorted(out, key=repr)


def test_items_need_one_worker_a_task(spark, data, monkeypatch):
    seen = []
    monkeypatch.setattr(decontaminate, "bitmap", lambda df, bits: (seen.append(df), bitmap(df, bits))[1])
    docs, bench = (spark.read.parquet(f"{data}/{t}.parquet") for t in ("documents", "benchmark"))
    assert decontaminate.decontaminated(docs.limit(5), bench).count() == 5
    assert seen and "MapInPandas" not in seen[0]._jdf.queryExecution().executedPlan().toString()


def test_decontamination(spark, odd):
    rng = random.Random(5)
    passages = [words(rng, rng.choice([1, 3, 12, 13, 14, 30]), 50) for _ in range(40)]
    items = [(i, p) for i, p in enumerate(passages)] + [(90, None), (91, ""), (92, passages[0].upper()), (None, "gone")]
    bench = spark.createDataFrame(items, "item_id long, text string")
    texts = []
    for _ in range(150):
        p = rng.choice(passages).split()
        a = rng.randrange(len(p))
        part = p if rng.random() < 0.5 else p[a : a + rng.choice([5, 12, 13, 20])]
        texts.append(f"{words(rng, rng.randrange(60), 300)}, {'; '.join(part)} {words(rng, rng.randrange(60), 300)}")
    df = docs_of(spark, texts, 100).unionByName(odd.select(*docs_of(spark, []).columns))
    got = decontaminate.decontaminated(df, bench).collect()
    rows = sorted([(r.doc_id, r.n_words, r.n_hit, r.n_items, r.items_sha256, r.contaminated) for r in got], key=repr)
    assert rows == brute_hits([(r.doc_id, r.text) for r in df.collect()], [x for x in items if x[0] is not None])
    kept = decontaminate.clean(df.withColumn("extra", F.lit(1)), bench)
    assert kept.columns == [*df.columns, "extra"] and kept.count() == sum(not r[5] for r in rows)


def test_winnowing_meets_every_shared_span():
    rng = np.random.default_rng(1)
    for _ in range(200):
        span = rng.integers(0, 5, 13).astype(np.uint64)
        a, b = (np.concatenate([rng.integers(0, 5, rng.integers(0, 30)).astype(np.uint64), span, rng.integers(0, 5, rng.integers(0, 30)).astype(np.uint64)]) for _ in range(2))
        pick = [set(g[decontaminate.winnowed(g, 9)].tolist()) for g in (textops.window_hashes(x, 5) for x in (a, b))]
        assert pick[0] & pick[1]


def test_decontamination_of_nothing(spark):
    none = spark.createDataFrame([], "item_id long, text string")
    assert decontaminate.decontaminated(docs_of(spark, ["a b"]), none).first().n_hit == 0
    assert decontaminate.decontaminated(docs_of(spark, []), none).count() == 0


# ---- 4, 6, 8 classifiers ------------------------------------------------------------------------------------------


def held(ids, n, r):
    return np.array([zlib.crc32(str(i).encode()) % n == r for i in ids])


def test_languages(spark, data, odd):
    df = spark.read.parquet(f"{data}/documents.parquet")
    got = langid.languages(df).toPandas().merge(df.select("doc_id", "lang").toPandas(), on="doc_id")
    assert (got["held_out"] == held(got["doc_id"], 4, 2)).all() and got["score"].between(0, 1).all()
    assert (got["lang_pred"] == got["lang"])[got["held_out"]].mean() > 0.95
    by = {(r.doc_id, r.lang_pred) for r in langid.languages(odd).collect()}
    assert (1, "und") in by and (2, "und") in by and (9, "und") in by and (8, "en") in by


def test_every_language_is_learned(spark):
    """More than 200 languages, the rarest of one document: none is left out, and the sample's bound is shared."""
    rows = [(1000 * k + i, f"text {k} {i}", f"l{k}") for k in range(230) for i in range(1 if k >= 200 else 4)] + [(900_000, "", "l229")]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    for most, each in ((80_000, 4), (460, 2), (10, 1)):
        texts, langs = langid.sample(df, F.lit(True), 400, most=most)
        assert len(set(langs)) == 230 and langs.count("l0") == each and len(texts) == 200 * each + 30


def test_network_gradients():
    net = langid.ByteNet(["a", "b"], embed=3, filters=4)
    rng = np.random.default_rng(0)
    x, y = rng.integers(0, 255, (8, langid.WINDOW)).astype(np.uint8), rng.integers(0, 2, 8)
    first = net.step(x, y)
    for _ in range(60):
        last = net.step(x, y)
    assert last < 0.3 * first
    t = net.tables()
    h = np.concatenate([np.maximum(net._responses(x, w).max(1), 0) for w in langid.WIDTHS], 1)
    z = h @ net.p["out"] + net.p["bias"]
    z = np.exp(z - z.max(1, keepdims=True))
    assert np.allclose(t.shares(x), z / z.sum(1, keepdims=True), atol=1e-4)


def test_quality(spark, data, odd):
    df, labels = (spark.read.parquet(f"{data}/{t}.parquet") for t in ("documents", "labels"))
    got = quality.quality(df, labels).toPandas().merge(labels.toPandas(), on="doc_id")
    assert (got["held_out"] == held(got["doc_id"], 5, 0)).all() and ((got["score"] >= 0.3) == (got["predicted"] == 1)).all()
    out = got[got["held_out"]]
    assert (out["predicted"] == out["quality"]).mean() > 0.95
    assert quality.quality(odd, labels).count() == odd.count()
    assert quality.accepted(odd, labels).columns == odd.columns
    none = labels.where("false")
    assert {round(r.score, 12) for r in quality.quality(odd, none).collect()} == {0.3}


def test_ranker_prefers_by_pairs():
    rng = np.random.default_rng(0)
    x = rng.random((400, len(quality.NAMES)))
    y = (x[:, 3] > 0.7).astype(int)
    model = quality.train(x, y, float((y == 0).mean()), 0.3)
    s = model.score(x)
    assert ((s >= 0.3) == (y == 1)).mean() > 0.93


def test_ranker_learns_from_all_labels(spark):
    """12 000 documents, more than a bound of 6 000: means, pairs and threshold are those of all; ranks are exact."""
    rng = np.random.default_rng(1)
    rows = [(i, " ".join(f"w{x}" for x in rng.integers(0, 1 + i % 7 * 3, 4 + i % 11))) for i in range(12_000)]
    docs = spark.createDataFrame([(i, t, "en", "s", len(t)) for i, t in rows], DOCS).repartition(8)
    labels = spark.createDataFrame([(i, int(i % 7 > 2 or i % 50 == 0)) for i, _ in rows], "doc_id long, quality int")
    model = quality.fitted(quality.features(docs), labels)
    kept = [(t, int(i % 7 > 2 or i % 50 == 0)) for i, t in rows if zlib.crc32(str(i).encode()) % 5]
    x, y = np.array([quality.statistics(t) for t, _ in kept]), np.array([y for _, y in kept])
    z = quality.expanded(x)
    assert np.allclose(model.mean, z.mean(0)) and np.allclose(model.scale, np.maximum(z.std(0), 1e-3))
    s, n = np.sort(model.raw(x)), int((y == 0).sum())
    assert abs(model.middle - (s[n - 1] + s[n]) / 2) < 1e-9
    whole = quality.train(x, y, float((y == 0).mean()), 0.3)
    assert np.corrcoef(whole.raw(x), model.raw(x))[0, 1] > 0.999
    values = spark.createDataFrame([(float(v),) for v in s], "v double")
    assert [common.ranked(values, k) for k in (0, 7, n, len(s) - 1)] == [s[k] for k in (0, 7, n, len(s) - 1)]


def test_pairs_of_a_rare_label(spark):
    """No row is left out of the groups, and none of them lacks the rare label."""
    rows = [(i, int(i >= 5), [float(i)] * len(quality.NAMES)) for i in range(20_000)]
    got = quality._grouped(spark.createDataFrame(rows, "doc_id long, y int, x array<double>"), {0: 5, 1: 19_995}).collect()
    good, bad = ([np.frombuffer(r[k], "<f8")[:: len(quality.NAMES)] for r in got] for k in ("good", "bad"))
    assert sorted(np.concatenate(good)) == list(range(5, 20_000)) and len(got) == 10
    assert all(len(b) for b in bad) and set(np.concatenate(bad)) == set(range(5))


def test_pair_sums_are_derivatives():
    rng = np.random.default_rng(2)
    good, bad, w = rng.normal(size=(7, 3)), rng.normal(size=(5, 3)), rng.normal(size=3)
    got = quality.pair_sums(good, bad, w)
    loss = lambda w: sum(np.log1p(np.exp(-(g - b) @ w)) for g in good for b in bad)
    move = np.eye(3) * 1e-4
    assert got[0] == 35 and abs(got[1] - loss(w)) < 1e-9
    assert np.allclose(got[2:5], [(loss(w + m) - loss(w - m)) / 2e-4 for m in move], atol=1e-5)
    assert np.allclose(got[5:].reshape(3, 3), [(quality.pair_sums(good, bad, w + m)[2:5] - quality.pair_sums(good, bad, w - m)[2:5]) / 2e-4 for m in move], atol=1e-5)


def test_toxicity(spark, data, odd):
    df, labels = (spark.read.parquet(f"/root/testdata/sf0.1/{t}.parquet") for t in ("documents", "labels"))
    got = toxicity.toxicity(df, labels).toPandas().merge(labels.toPandas(), on="doc_id")
    out = got[got["held_out"]]
    assert (out["predicted"][out["toxic"] == 1].mean() >= 0.9) and (out["predicted"][out["toxic"] == 0].mean() < 0.01)
    assert toxicity.toxicity(odd, labels).count() == odd.count()
    assert {r.score for r in toxicity.toxicity(odd, labels.where("false")).collect()} == {0.5}


def test_machine_learns_pairs():
    """Two terms that only together mean label 1."""
    rng = np.random.default_rng(0)
    docs, y = [], []
    for _ in range(1200):
        a, b = rng.random() < 0.5, rng.random() < 0.5
        docs.append(np.unique(np.array([5] * a + [9] * b + rng.integers(100, 140, 6).tolist(), np.int64)))
        y.append(int(a and b))
    model = toxicity.train(docs, np.array(y), float(np.mean(y)))
    p = [model.logit(d) > 0 for d in docs]
    assert np.mean(np.array(p) == np.array(y, bool)) > 0.97


def paired_only(seed=0, n=4000):
    """Ten insults and ten groups in every document, one of each, equally often under both labels; which goes with which makes the label."""
    rng = np.random.default_rng(seed)
    names = rng.permutation(1 << 20)[:2020]
    docs, y = [], []
    for _ in range(n):
        i, j = rng.integers(0, 10, 2)
        docs.append(np.unique(np.r_[names[rng.integers(20, 2020, rng.integers(20, 120))], names[i], names[10 + j]]))
        y.append(int((i + j) % 2 == 0))
    return docs, np.array(y)


def test_pairs_decide_where_single_terms_tell_nothing():
    """With its factors the machine finds every document; without them, as a linear model, no better than chance."""
    docs, y = paired_only()
    model = toxicity.train(docs[:3000], y[:3000], 0.5)
    rows, want = docs[3000:], y[3000:] == 1
    said = np.array([model.logit(d) > 0 for d in rows])
    assert said[want].mean() > 0.95 and said[~want].mean() < 0.05
    model.factors = np.zeros_like(model.factors)
    linear = np.array([model.logit(d) > 0 for d in rows])
    assert abs(linear[want].mean() - linear[~want].mean()) < 0.1


def test_logit_and_evidence_equal_plain_sums():
    rng = np.random.default_rng(2)
    cells = np.sort(rng.permutation(1 << 20)[:30])
    model = toxicity.FactorizationMachine(cells, rng.normal(size=30), rng.normal(size=(30, 3)), 0.7)
    for n in (0, 1, 2, 9):
        have = rng.choice(30, n, replace=False)
        doc = np.r_[cells[have], [int(next(c for c in range(1 << 20) if c not in set(cells)))]]
        want = 0.7 + sum(model.weights[i] for i in have) + sum(float(np.dot(model.factors[i], model.factors[j])) for i in have for j in have if i < j)
        assert abs(model.logit(doc) - want) < 1e-9
    rows = [np.unique(rng.integers(0, 12, 6)) for _ in range(200)]
    y, p = rng.integers(0, 2, 200), rng.random(200)
    got = toxicity.pair_evidence(rows, y, p, 12, least=2, widest=100, floor=0.0)
    for a in range(12):
        best = 0.0
        for b in range(12):
            both = [i for i, r in enumerate(rows) if a != b and a in r and b in r]
            if both:
                best = max(best, abs(sum(y[i] - p[i] for i in both)) / max(1e-9, sum(max((y[i] - p[i]) ** 2, p[i] * (1 - p[i])) for i in both)) ** 0.5)
        assert abs(got[a] - best) < 1e-9


def test_machine_learns_rare_terms():
    """Terms of 5 to 20 of 3 000 toxic and of no clean documents all raise the score; 20 are enough to say toxic where nothing else does."""
    rng = np.random.default_rng(0)
    rare = {200 + k: k for k in (5, 8, 12, 20)}
    marks = [c for c, k in rare.items() for _ in range(k)]
    docs = [np.unique(np.r_[marks[i] if i < len(marks) else 9, rng.integers(100, 140, 6)]) for i in range(3000)]
    docs += [np.unique(rng.integers(100, 140, 6)) for _ in range(3000)]
    model = toxicity.train(docs, np.repeat([1, 0], 3000), 0.5)
    plain = np.arange(100, 106)
    assert all(model.logit(np.r_[plain, c]) > model.logit(plain) for c in rare)
    assert model.logit(np.r_[plain, 220]) > 0 > model.logit(plain)


def test_scores_of_texts_equal_plain_computation(spark):
    """Language shares by sliding every filter over every window, quality by counting in plain Python."""
    rng = np.random.default_rng(1)
    net = langid.ByteNet(["a", "b", "c"], embed=4, filters=5, seed=3)
    for _ in range(20):
        net.step(rng.integers(1, 255, (16, langid.WINDOW)).astype(np.uint8), rng.integers(0, 3, 16))
    texts = ["short", "été über " * 60, "x" * 193, "words " * 100]
    lang, score = net.tables().predict(texts)
    for t, name, s in zip(texts, lang, score, strict=True):
        raw, total = t.encode(), np.zeros(3)
        for lo in range(0, len(raw), langid.WINDOW):
            piece = raw[lo : lo + langid.WINDOW]
            x = list(piece) + [0] * (langid.WINDOW - len(piece))
            h = []
            for w in langid.WIDTHS:
                for f in range(5):
                    top = max(sum(float(net.p["emb"][x[i + k]] @ net.p[f"w{w}"][k][:, f]) for k in range(w)) + net.p[f"b{w}"][f] for i in range(len(x) - w + 1))
                    h.append(max(0.0, top))
            z = np.exp(np.array(h) @ net.p["out"] + net.p["bias"])
            total += z / z.sum() * len(piece)
        total /= len(raw)
        assert name == net.langs[int(total.argmax())] and abs(s - total.max()) < 1e-4

    def counted(text):
        ws = [w for w in re.split("[ \t\n\x0b\f\r]+", text) if w]
        low = [re.sub("[A-Z]", lambda m: m[0].lower(), w) for w in ws]
        return {"log_words": np.log1p(len(ws)), "distinct": len(set(low)) / len(ws), "top_word_again": (max(map(low.count, low)) - 1) / len(ws), "repeats": np.mean([a == b for a, b in zip(low, low[1:])]) if len(ws) > 1 else 0, "has_words": 1}

    for t in ("One two two TWO three!", "a", "é é b\nB c"):
        got = dict(zip(quality.NAMES, quality.statistics(t), strict=True))
        assert all(abs(got[k] - v) < 1e-9 for k, v in counted(t).items())
    model = quality.Ranker(rng.normal(size=34), np.full(34, 2.0), rng.normal(size=34), 0.4, 0.3)
    x = quality.statistics("Some text, some words.")
    wide = [*x, *[max(v, 0) ** 0.5 for v in x]]
    raw = sum(w * min(6, max(-6, (v - m) / 2.0)) for w, v, m in zip(model.weights, wide, model.mean, strict=True))
    assert abs(model.score(x[None])[0] - 1 / (1 + np.exp(-(raw - 0.4 + np.log(0.3 / 0.7))))) < 1e-9


def test_classifiers_of_nothing(spark, odd):
    """Empty tables, no labels, labels of one kind, and labels many times over."""
    none, labels = odd.where("false"), spark.createDataFrame([(i, i % 2, i % 2) for i in (4, 6, 7, 8, 9)], "doc_id long, quality int, toxic int")
    assert langid.languages(none).count() == quality.quality(none, labels).count() == toxicity.toxicity(none, labels).count() == 0
    assert {round(r.score, 9) for r in quality.quality(odd, labels.where("false")).collect()} == {0.3}
    one = labels.withColumns({"quality": F.lit(1), "toxic": F.lit(1)})
    assert toxicity.toxicity(odd, one).count() == quality.quality(odd, one).count() == odd.count()
    many = odd.withColumn("again", F.explode(F.sequence(F.lit(1), F.lit(50))))
    texts, langs = langid.sample(many, F.lit(True), 400)
    assert len(texts) == len(set(zip(texts, langs))) + 1  # ids 4 and 5 have one text
    got = quality.labelled_sample(many, labels.select("doc_id", F.col("quality").alias("y")), F.lit(True), 100, lambda t: [float(len(t or ""))], "array<double>")
    assert len(got[0]) == 5


# ---- 5 chat -------------------------------------------------------------------------------------------------------


def test_chat_round_trip(spark):
    rng = random.Random(6)
    bits = ["[INST]", "[/INST]", "<s>", "</s>", "[SYS]", "[/SYS]", "[ROLE]", "[/ROLE]", "[/TURN]", "\\", "[", "<", "]", "/", " ", "\n", "é", "x", "INST]", "[\\INST]"]
    text = lambda: None if rng.random() < 0.05 else "".join(rng.choice(bits) for _ in range(rng.randrange(12)))
    convs = [[(rng.choice(["user", "assistant", "system", "tool", "[/ROLE]", "", None]), text()) for _ in range(rng.randrange(5))] for _ in range(300)]
    df = spark.createDataFrame([(i, c) for i, c in enumerate(convs)], "conv_id long, turns array<struct<role:string,text:string>>")
    out = chat.formatted(df).withColumn("back", chat.parsed(F.col("formatted"))).collect()
    for r in out:
        want = [(a or "", b or "") for a, b in convs[r.conv_id]]
        assert [(t.role, t.text) for t in r.back] == want
        lossy = "".join(re.sub(r"(?s)\\(.)", r"\1", r.formatted[s.start : s.start + s.length]) for s in r.loss)
        assert lossy == "".join(b for a, b in want if a == "assistant")


def test_chat_long_texts(spark):
    df = spark.createDataFrame([(1, 0, "user", "[" * 200_000), (1, 1, "assistant", "<s" * 100_000), (None, None, None, None)], "conv_id long, turn long, role string, text string")
    rows = {r.conv_id: r for r in chat.digest(df).collect()}
    assert rows[1].n_turns == 2 and rows[1].loss_chars == 200_000 and rows[None].n_turns == 1


def test_chat_layouts(spark):
    recs = ['{"prompt":"a","response":"b"}', '{"messages":[{"role":"user","content":"x"}]}', '{"instruction":"do","input":"this","output":"ok"}', '{"conversations":[{"from":"human","value":"h"}]}', '{"zzz":1}', "bad", None]
    df = spark.createDataFrame([(r, "keep") for r in recs], "j string, layout string")
    got = [None if r.turns is None else [(t.role, t.text) for t in r.turns] for r in chat.turns_of_json(df, "j").collect()]
    assert got == [[("user", "a"), ("assistant", "b")], [("user", "x")], [("user", "do\n\nthis"), ("assistant", "ok")], [("user", "h")], None, None, None]


def test_chat_fingerprints_tell_layouts_apart(spark):
    """All levels and elements, odd names, empty lists, null fields, and columns whose names an operator might use."""
    recs = {
        '{"messages":[{"role":"user","content":"x"},{"role":"assistant"}]}': [("user", "x"), ("assistant", None)],
        '{"messages":[]}': [], '{"messages":["a"]}': None, '{"prompt":"a","response":null}': [("user", "a"), ("assistant", None)],
        '{"prompt":1.5,"response":true}': [("user", "1.5"), ("assistant", "true")], '{"a\'b":1,"x.y":"2"}': None, '{"prompt: STRING, response":"b"}': None, "[]": None,
        '{"messages":[{"role":"user","content":"x"},{"role":"user","content":"x","n":1}]}': None, '{"data":{"messages":[{"role":"u","content":"c"}]}}': None,
    }
    df = spark.createDataFrame([(r, "keep", 1, "mine", "t") for r in recs], "j string, layout string, record0 int, own_layout string, turns string")
    out = chat.turns_of_json(df, "j")
    assert out.columns == ["j", "record0", "own_layout", "layout", "turns"]
    for r in out.collect():
        assert (None if r.turns is None else [(t.role, t.text) for t in r.turns]) == recs[r.j] and r.record0 == 1 and r.own_layout == "mine"
    mixed = spark.createDataFrame([(1, "p", "r", None), (2, None, None, [("user", "t"), (None, "u")]), (3, None, None, [])], "id int, prompt string, response string, messages array<struct<role:string,content:string>>")
    got = {r.id: [(t.role, t.text) for t in r.turns] for r in chat.turns_of_frame(mixed, ["id"]).collect()}
    assert got == {1: [("user", "p"), ("assistant", "r")], 2: [("user", "t"), (None, "u")], 3: []}
    half = spark.createDataFrame([(1, "p", None)], "id int, prompt string, response string")
    assert [[(t.role, t.text) for t in r.turns] for r in chat.turns_of_frame(half, ["id"]).collect()] == [[("user", "p"), ("assistant", None)]]
    with pytest.raises(ValueError):
        chat.turns_of_frame(spark.createDataFrame([(1, "z")], "id int, zzz string"), ["id"])
    clash = spark.createDataFrame([(1, 0, "user", "a", "m", "l")], "conv_id long, turn long, role string, text string, messages string, layout string")
    assert chat.digest(clash).first().n_turns == 1 and chat.digest(clash.where("false")).count() == 0


# ---- 7 near duplicates --------------------------------------------------------------------------------------------


def brute_components(rows):
    sets, where = [], []
    for i, t in rows:
        w = (t or "").encode().lower().split()
        sets.append({tuple(w[j : j + 5]) for j in range(max(1, len(w) - 4))} if w else set())
        where.append(i)
    boss = list(range(len(rows)))

    def root(x):
        while boss[x] != x:
            x = boss[x]
        return x

    for a in range(len(rows)):
        for b in range(a):
            both = len(sets[a] & sets[b])
            if both and 100 * both >= 80 * (len(sets[a]) + len(sets[b]) - both):
                boss[root(a)] = root(b)
    least = {}
    for x in range(len(rows)):
        if where[x] is not None:
            r = root(x)
            least[r] = min(least.get(r, where[x]), where[x])
    return sorted([(where[x], len(sets[x]), least.get(root(x)) if sets[x] else where[x]) for x in range(len(rows))], key=repr)


@pytest.mark.parametrize("seed", range(3))
def test_near_duplicates(spark, odd, seed):
    rng = random.Random(seed)
    texts = []
    for _ in range(25):
        base = words(rng, rng.choice([3, 8, 40, 120])).split()
        for _ in range(rng.choice([1, 2, 6])):
            w = list(base)
            for _ in range(rng.randrange(4)):
                k = rng.randrange(len(w))
                w[k : k + 1] = rng.choice([[], [w[k], "new"], [f"n{rng.randrange(99)}"]])
            texts.append(" ".join(w))
    df = docs_of(spark, texts, 100).unionByName(odd.select(*docs_of(spark, []).columns)).repartition(3)
    got = sorted([(r.doc_id, r.n_shingles, r.component_id) for r in jaccard.near_duplicates(df).collect()], key=repr)
    assert got == brute_components([(r.doc_id, r.text) for r in df.collect()])


def test_near_duplicates_chain_and_shared_passage(spark):
    """A chain whose ends do not link; and many texts with one passage that do not link."""
    rng = random.Random(9)
    base = [f"b{i}" for i in range(200)]
    chain = [" ".join([f"c{k}_{i}" if i < 6 * k else base[i] for i in range(200)]) for k in range(8)]
    passage = words(rng, 60)
    apart = [f"{words(rng, 70, 10**6)} {passage} {words(rng, 70, 10**6)}" for _ in range(60)]
    df = docs_of(spark, chain + apart)
    got = sorted([(r.doc_id, r.n_shingles, r.component_id) for r in jaccard.near_duplicates(df).collect()], key=repr)
    assert got == brute_components([(r.doc_id, r.text) for r in df.collect()])


def test_long_lists_are_dealt_and_joined(spark, monkeypatch):
    """Every list of two or more in parts, and pairs that must meet in 1 to 4 short lists: the same groups."""
    rng = random.Random(21)
    base = [f"b{i}" for i in range(60)]
    near = [" ".join(w if rng.random() > 0.02 else f"x{rng.randrange(99)}" for w in base) for _ in range(40)]
    tiny = ["a b", "a b", "a b c d e f", "a b c d e f g", "q"]
    df = docs_of(spark, near + tiny + [words(rng, 30) for _ in range(30)])
    want = brute_components([(r.doc_id, r.text) for r in df.collect()])
    made = jaccard._lists
    for meet in (1, 2, 4):

        def forced(sums, cells, meet=meet):
            lists = made(sums, cells)
            lists.long, lists.meet = 0, meet
            return lists

        monkeypatch.setattr(jaccard, "_lists", forced)
        assert sorted([(r.doc_id, r.n_shingles, r.component_id) for r in jaccard.near_duplicates(df, cells=10).collect()], key=repr) == want


def test_beyond_broadcast_limits(spark, odd, monkeypatch):
    """Joins that are broadcast up to a number of rows give the same rows beyond it."""
    many = docs_of(spark, [words(random.Random(i // 3), 40) for i in range(30)], 100).unionByName(odd.select(*docs_of(spark, []).columns))
    bench = spark.createDataFrame([(1, words(random.Random(2), 40))], "item_id long, text string")
    runs = (
        lambda: jaccard.near_duplicates(many), lambda: jaccard.one_of_each(many).select("doc_id", "text"), lambda: decontaminate.clean(many, bench).select("doc_id", "text"),
        lambda: packing.digest(packing.packed(many.where("doc_id >= 100"), packing.public_vocabulary())), lambda: langid.languages(many).select("doc_id", "lang_pred"),
    )
    within = [sorted(map(tuple, f().collect()), key=repr) for f in runs]
    for module in (jaccard, decontaminate, langid):
        monkeypatch.setattr(module, "broadcast_if_small", lambda df, rows=0: df)
    monkeypatch.setattr(packing, "BROADCAST_ROWS", 0)
    assert [sorted(map(tuple, f().collect()), key=repr) for f in runs] == within


def test_written_tables_go_when_superseded(spark):
    from sprintframe.llm import common

    a = common.written(spark.range(5), "kept")
    b = common.written(a.select("id"), "more")
    common.forget(a)
    common.forget(spark.range(3))  # nothing of ours
    assert b.count() == 5 and a._written_at not in [x for _, x in common._written] and b._written_at in [x for _, x in common._written]
    before = len(common._written)
    jaccard.near_duplicates(docs_of(spark, [words(random.Random(1), 30)] * 4)).collect()
    assert len(common._written) - before <= 6


def test_folding_in_place(spark):
    rows = spark.range(5000).select((F.xxhash64("id")).alias("h")).repartition(7)
    bits = set((np.array([r.h for r in rows.collect()], np.int64).view(np.uint64) >> np.uint64(50)).tolist())
    got = bitmap(rows, 14)
    assert {i for i in range(1 << 14) if got[i >> 3] >> (i & 7) & 1} == bits
    assert not bitmap(rows.where("false"), 14).any()


def test_one_of_each(spark, odd):
    left = jaccard.one_of_each(odd)
    assert left.columns == odd.columns
    ids = sorted([r.doc_id for r in left.collect()], key=repr)
    # 5 copies 4, the row of id 7 is there twice, and 1, 2, 3 have no words
    assert ids == sorted([1, 2, 3, 4, 6, 7, None, 8, 9], key=repr)
    assert jaccard.one_of_each(odd.where("false")).count() == 0


def test_parity_bounds_difference():
    rng = np.random.default_rng(3)
    for _ in range(100):
        a = np.unique(rng.integers(0, 2**63, rng.integers(1, 300)).astype(np.uint64))
        b = np.unique(np.concatenate([rng.choice(a, rng.integers(0, len(a) + 1)), rng.integers(0, 2**63, rng.integers(1, 300)).astype(np.uint64)]))
        assert jaccard.parity_distance(jaccard.parity(a), jaccard.parity(b)) <= len(np.setxor1d(a, b))


def test_components(spark):
    rng = random.Random(4)
    edges = [(rng.randrange(200), rng.randrange(200)) for _ in range(140)] + [(300 + i, 301 + i) for i in range(60)]
    got = {r.node: r.component for r in components.components(spark.createDataFrame(edges, "u long, v long")).collect()}
    boss = {x: x for e in edges for x in e if e[0] != e[1]}

    def root(x):
        while boss[x] != x:
            x = boss[x]
        return x

    for a, b in edges:
        if a != b:
            x, y = root(a), root(b)
            boss[max(x, y)] = min(x, y)
    assert got == {x: root(x) for x in boss}


# ---- 9 top-k ------------------------------------------------------------------------------------------------------


def test_topk(spark):
    rng = np.random.default_rng(5)
    vecs = [[float(x) for x in np.round(rng.normal(size=4), 1)] for _ in range(300)]
    rows = [(i, v) for i, v in enumerate(vecs)] + [(400, None), (401, [1.0, None, 1.0, 1.0]), (402, [float("nan")] * 4), (450, [float("inf")] * 4), (None, [9.0] * 4), (500, [1.0, 2.0]), (501, [3.0, 4.0]), (550, []), (0, vecs[0])]
    df = spark.createDataFrame([(i, v, 0, 0) for i, v in rows], "vec_id long, embedding array<float>, rank int, q int").repartition(4)
    ok = [(i, np.floor(256 * np.array(v, np.float32).astype(float))) for i, v in rows if i is not None and v is not None and all(x is not None and np.isfinite(x) for x in v)]
    want = []
    for q, a in {(i, tuple(v)): (i, v) for i, v in ok}.values():
        if q % 50 == 0:
            all_ = sorted((-int(a @ b), i) for i, b in ok if i != q and len(a) == len(b))[:5]
            want += [(q, n + 1, i, -s) for n, (s, i) in enumerate(all_)]
    for block, tile in ((2048, 2048), (3, 7)):
        got = topk.exact_topk(df, F.col("vec_id") % 50 == 0, block=block, tile=tile)
        assert sorted((r.query_id, r.rank, r.vec_id, r.score) for r in got.collect()) == sorted(want)
    assert topk.exact_topk(df.where("false"), F.lit(True)).count() == 0


def test_topk_plan_does_not_grow_with_queries(spark):
    """Many blocks of queries make the same plan and no more jobs than one."""
    df = spark.range(600).select(F.col("id").alias("vec_id"), F.array(*[(F.pmod(F.xxhash64("id", F.lit(k)), F.lit(64)) / 64).cast("float") for k in range(4)]).alias("embedding"))
    plans, results = [], []
    for block in (16, 10_000):
        out = topk.exact_topk(df, F.lit(True), block=block, tile=32)
        plans.append(out._jdf.queryExecution().optimizedPlan().toString().count("\n"))
        got = sorted(map(tuple, out.collect()))
        assert len(got) == 600 * 5
        results.append(got)
    assert plans[0] == plans[1] and results[0] == results[1]
    assert topk.exact_topk(df, F.lit(True), block=50, tile=32, shard_values=100).count() == 3000


def test_topk_of_large_components():
    q, x = np.array([[3e9, 1.0]]), np.array([[3e9, 2.0], [3e9, 1.0], [1.0, 1.0]])
    scores, ids = topk.tile_best(q, np.array([7]), x, np.array([1, 2, 3]), 2)
    assert ids.tolist() == [[1, 2]] and scores.tolist() == [[9 * 10**18 + 2, 9 * 10**18 + 1]]


# ---- 10 sharding --------------------------------------------------------------------------------------------------


def test_sharding(spark, odd):
    rng = random.Random(7)
    same_text = words(rng, 50)
    df = docs_of(spark, [same_text] * 300 + [words(rng, rng.randrange(1, 90)) for _ in range(600)], 100).unionByName(odd.where("doc_id IS NULL OR doc_id NOT IN (4, 5)").select(*docs_of(spark, []).columns))
    rows = sharding.shards_by_bytes(df, 16, ranges=32).collect()
    assert len(rows) == df.count() and {r.shard for r in rows} == set(range(16))
    size, slots = {}, {}
    for r in rows:
        size[r.shard] = size.get(r.shard, 0) + r["size"]
        slots.setdefault(r.shard, []).append(r.slot)
    assert all(sorted(s) == list(range(len(s))) for s in slots.values())
    assert max(size.values()) - min(size.values()) <= 2 * max(r["size"] for r in rows)
    want = sorted(((r.doc_id, len((r.text or "").encode()) + 1, zlib.crc32((r.text or "").encode())) for r in df.collect()), key=repr)
    assert sorted(((r.doc_id, r["size"], r.text_crc32) for r in rows), key=repr) == want
    assert sharding.shards_by_bytes(df.where("false")).count() == 0


# ---- SQL twins ----------------------------------------------------------------------------------------------------


@pytest.mark.parametrize("name", ["op1_url_filter", "op3_decontamination", "op5_chat_format", "op7_ngram_jaccard", "op9_exact_topk"])
def test_same_as_sql(spark, data, name):
    from sprintframe.llm import queries

    same(queries.queries()[name](spark, data), queries.oracle_sql()[name], connect(data))
