"""Corpus pipeline: language identification, SimHash near-dedup, benchmark decontamination, redaction, packing.

Each stage takes (spark, docs, sf_dir) and works on all its predecessor kept; all but the last return the columns of
documents. `run` writes each stage's result as Parquet in the shared folder and gives it, read again, to the next.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from farcell.llm.common import free_heaps, free_shuffles, load, written
from farcell.llm.decontam import without_contaminated
from farcell.llm.entries import vocabulary
from farcell.llm.language import identified_only
from farcell.llm.near_copies import LEAST_SHARE
from farcell.llm.packing import pack
from farcell.llm.pii import redacted
from farcell.llm.simhash import one_of_each_group


def language_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents whose language can't be told (no text, or no letter in it)."""
    return identified_only(docs)


def near_dedup_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one document, the one with the least doc_id, of each group of near copies: by SimHash, then by shared five-word shingles."""
    free_shuffles(spark)
    free_heaps(spark)
    return one_of_each_group(docs, least_share=LEAST_SHARE)


def decontamination_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents that hold a benchmark item."""
    free_shuffles(spark)
    free_heaps(spark)
    return without_contaminated(docs, load(spark, sf_dir, "benchmark"))


def redaction_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Replaces personal data in texts and counts the characters anew."""
    free_shuffles(spark)
    free_heaps(spark)
    return redacted(docs).withColumn("n_chars", F.when(F.col("text").isNotNull(), F.char_length("text").cast("long")).otherwise(F.col("n_chars")))


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sequences of at most 2048 tokens."""
    free_shuffles(spark)
    free_heaps(spark)
    return pack(docs, vocabulary())


STAGES = [
    ("language identification", language_stage),
    ("simhash near-dedup", near_dedup_stage),
    ("benchmark decontamination", decontamination_stage),
    ("personal data", redaction_stage),
    ("best-fit packing", packing_stage),
]

# Learned models, hashes and a tokenizer take part, which SQL does not have; tests compare with a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = written(docs, f"stage-{k}")
    return docs
