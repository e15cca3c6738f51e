"""Corpus cleaning pipeline: quality classifier, line dedup, near-dedup, decontamination, BPE.

Each stage takes (spark, docs, sf_dir), works on all that its predecessor kept and returns the columns of
documents; the last one returns the token digests of the documents that are left. The driver lives through all stages, so each
begins with giving back what the ones before have left unused. SQL cannot express the classifier
or the encoder, so ORACLE_SQL is None and tests hold each stage against brute force.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from narrowreal.llm import bpe, decontaminate, line_dedup, near_duplicates, quality
from narrowreal.llm.common import cut, release, table
from narrowreal.llm.queries import tokenizer_text


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality classifier rejects (score under 0.3) go."""
    release(spark)
    machine = quality.train(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
    release(spark)
    return quality.score(docs, machine).where("score >= 0.3").select(docs.columns)


def line_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines alike an earlier line go; text and n_chars follow."""
    release(spark)
    return line_dedup.dedup(docs)


def near_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates (two-word shingles as in op2_near_duplicates, 0.8) stays."""
    release(spark)
    return near_duplicates.keep_one(docs, size=2, percent=80)


def benchmark_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with a twentieth or more of their words in benchmark windows go."""
    release(spark)
    return decontaminate.clean(docs, table(spark, sf_dir, "benchmark"))


def token_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Ids and decoded text of what is left, as digests."""
    release(spark)
    return bpe.round_trip(docs, bpe.Vocabulary(tokenizer_text()), ["doc_id"])


STAGES = [("quality", quality_stage), ("line_dedup", line_stage), ("near_dedup", near_stage), ("decontaminate", benchmark_stage), ("bpe", token_stage)]
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the documents table; each result is written before the next stage reads it."""
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = cut(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
