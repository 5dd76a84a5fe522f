"""A training corpus from documents: filters, near duplicates, decontamination, packing.

STAGES lists the stages in order; each takes (spark, docs, sf_dir) and returns the
documents it keeps, with the columns of documents, but the last, which returns
packed pieces.  run() writes each stage's result as Parquet in the shared folder
and reads it as the next one's documents, so a lost executor costs one stage at
most.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from sprintframe.llm import decontaminate, jaccard, langid, packing, quality
from sprintframe.llm.common import forget, written

def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality ranker accepts."""
    return quality.accepted(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))


def language_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language stands out: not `und`, and not nearly even between the learned languages."""
    return langid.in_known_language(docs)


def near_duplicate_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies: the one of smallest id; texts without words stay."""
    return jaccard.one_of_each(docs)


def decontamination_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no benchmark passage, by the share of their words that are hit."""
    return decontaminate.clean(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of sequences of 4096 tokens, mixed by source."""
    return packing.digest(packing.packed(docs, packing.public_vocabulary()))


STAGES = [
    ("quality classifier", quality_stage),
    ("language ID", language_stage),
    ("n-gram Jaccard join", near_duplicate_stage),
    ("benchmark decontamination", decontamination_stage),
    ("packing", packing_stage),
]

#: trained models, similarity groups and a tokenizer are beyond SQL; tests compare with plain versions
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents; the packed pieces."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for n, (_, stage) in enumerate(STAGES):
        before, docs = docs, stage(spark, docs, sf_dir)
        if n + 1 < len(STAGES):
            docs = written(docs, f"stage-{n}")
            forget(before)  # of a stage that is read no more; the given table is not ours
    return docs
