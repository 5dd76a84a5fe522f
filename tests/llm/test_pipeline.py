"""The pipeline's stages by their effect on planted cases."""

import random

from pyspark.sql import functions as F

import corpus_pipeline
from sprintframe.llm import decontaminate, jaccard, langid, packing, quality

from .test_operators import brute_components, brute_hits


def test_stages_do_what_their_operators_say(spark, data):
    docs = spark.read.parquet(f"{data}/documents.parquet")
    labels, bench = (spark.read.parquet(f"{data}/{t}.parquet") for t in ("labels", "benchmark"))
    stages = dict(corpus_pipeline.STAGES)
    ids = lambda df: sorted(r.doc_id for r in df.select("doc_id").collect())

    kept = stages["quality classifier"](spark, docs, data)
    assert kept.columns == docs.columns
    assert ids(kept) == ids(quality.quality(docs, labels).where("predicted = 1"))

    kept = stages["language ID"](spark, docs, data)
    assert ids(kept) == ids(langid.languages(docs).where("lang_pred <> 'und' AND score >= 0.3"))

    kept = stages["n-gram Jaccard join"](spark, docs, data)
    groups = jaccard.near_duplicates(docs).collect()
    assert ids(kept) == sorted({r.component_id for r in groups})

    kept = stages["benchmark decontamination"](spark, docs, data)
    assert ids(kept) == ids(decontaminate.decontaminated(docs, bench).where("NOT contaminated"))


def test_run(spark, data):
    """Exactly the documents that the stages keep one after the other, with near copies and benchmark passages found by brute force, and every token of them."""
    docs = spark.read.parquet(f"{data}/documents.parquet")
    labels, bench = (spark.read.parquet(f"{data}/{t}.parquet") for t in ("labels", "benchmark"))
    good = {r.doc_id for r in quality.quality(docs, labels).where("score >= 0.3").collect()}
    docs = docs.where(F.col("doc_id").isin(good))
    langs = {r.lang for r in docs.where("crc32(cast(doc_id as string)) % 4 <> 2").select("lang").distinct().collect()} - {None}
    told = langid.languages(docs).collect()
    least = 1 / len(langs) + (1 - 1 / len(langs)) / 15
    texts = {r.doc_id: r.text for r in docs.where(F.col("doc_id").isin([r.doc_id for r in told if r.lang_pred != "und" and r.score >= least])).collect()}
    first = {c for _, _, c in brute_components(sorted(texts.items()))}
    items = [(r.item_id, r.text) for r in bench.collect()]
    clean = {x[0] for x in brute_hits([(i, texts[i]) for i in first], items) if not x[5]}

    pieces = corpus_pipeline.run(spark, data).toPandas()
    assert set(pieces["doc_id"]) == clean
    encoder = packing.Encoder(packing.public_vocabulary())
    n = {i: len(encoder.encode([texts[i]])[0]) // 4 + 1 for i in clean}
    assert pieces.groupby("doc_id")["length"].sum().to_dict() == n
    assert (pieces.groupby("sequence_id")["length"].sum().sort_index().iloc[:-1] == 4096).all()
    assert packing.END_ID == 2


def test_hot_group(spark):
    """A third of all rows are copies of one text; one of them stays, and nothing else goes."""
    rng = random.Random(0)
    text = " ".join(f"w{rng.randrange(999)}" for _ in range(80))
    rows = [(i, text if i % 3 == 0 else " ".join(f"v{rng.randrange(10**6)}" for _ in range(60)), "en", "s", 0) for i in range(300)]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    left = sorted(r.doc_id for r in corpus_pipeline.near_duplicate_stage(spark, df, "").collect())
    assert left == [0] + [i for i in range(300) if i % 3]
