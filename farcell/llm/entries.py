"""Registered queries of this subpackage and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from farcell.llm import decontam, language, license_scan, pii, quality, secret_scan, simhash, vector_dedup
from farcell.llm.common import load, scratch
from farcell.llm.packing import pack
from farcell.llm.token_files import read_manifest, read_token_files, write_token_files


def vocabulary() -> str:
    from farcell import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def op1_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secret_scan.scan(load(spark, sf_dir, "documents"))


def op2_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    held = decontam.contaminated(load(spark, sf_dir, "documents"), load(spark, sf_dir, "benchmark"))
    return held.select("doc_id", "item_id", "n_windows", "n_found", F.round("share", 6).alias("share"), "n_slots")


def op3_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = scratch(spark, "tokens")
    write_token_files(load(spark, sf_dir, "documents"), path, vocabulary())
    return read_token_files(read_manifest(spark, path), path)


def op4_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return license_scan.scan(load(spark, sf_dir, "documents"))


def op5_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language.identify(load(spark, sf_dir, "documents"))


def op6_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.scan(load(spark, sf_dir, "documents"))


def op7_vector_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return vector_dedup.near_vectors(load(spark, sf_dir, "embeddings"))


def op8_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(load(spark, sf_dir, "documents"), vocabulary())


def op9_simhash_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_groups(load(spark, sf_dir, "documents"))


def op10_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.classify(load(spark, sf_dir, "documents"), load(spark, sf_dir, "labels"))


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    found = [op1_secret_scan, op2_decontamination, op3_token_files, op4_license_scan, op5_language, op6_personal_data, op7_vector_dedup, op8_best_fit_packing, op9_simhash_dedup, op10_quality]
    return {f.__name__: f for f in found} | {"pipeline": pipeline}


def oracle_sql() -> dict[str, str]:
    return {"op2_decontamination": decontam.sql(), "op4_license_scan": license_scan.sql(), "op7_vector_dedup": vector_dedup.sql()}
