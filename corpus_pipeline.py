"""Corpus pipeline: quality, language, near-duplicates, benchmark leaks, tokens.

Each stage takes (spark, docs, sf_dir) and gives a DataFrame; ``run`` writes each stage's rows to the shared
folder and reads them again as the next one's documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from mentionweave.llm import bpe, decontaminate, langid, neardup, quality
from mentionweave.llm.common import table, written
from mentionweave.llm.queries import pattern, vocabulary


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose probability of the top grade is at least ``quality.MIN_TAIL``."""
    return quality.select_good(docs, quality.fit(docs, table(spark, sf_dir, "labels")))


def language_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in a learned language."""
    return langid.keep_identified(docs)


def near_duplicate_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document of the smallest doc_id of each group linked by a likeness of 0.8 of 5-word shingles."""
    return neardup.keep_one(docs)


def decontamination_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a benchmark window."""
    return decontaminate.decontaminate(docs, table(spark, sf_dir, "benchmark"))


def token_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, n_tokens and digests of ids and of the text decoded from them."""
    return bpe.digests(docs, vocabulary("byte_bpe_multi_50k.tiktoken"), pattern())


STAGES = [
    ("quality classifier", quality_stage),
    ("language id", language_stage),
    ("near-duplicates", near_duplicate_stage),
    ("decontamination", decontamination_stage),
    ("byte-level BPE", token_stage),
]

#: Quality and language are learned, which SQL cannot express; tests hold the stages against brute force.
ORACLE_SQL: str | None = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES[:-1]):
        docs = written(stage(spark, docs, sf_dir), f"stage{k}")
    return STAGES[-1][1](spark, docs, sf_dir)
