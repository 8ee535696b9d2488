"""The corpus operators' queries, with production parameters over whole tables, and SQL where it can express them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from tuplescout.llm import bpe, chat, exact_dedup, fingerprints, jaccard_join, licences, mixing, quality, suffix_dedup, toxicity
from tuplescout.llm.common import table

#: The vocabulary of the BPE query, among the public tokenizers' files.
BPE_FILE = "byte_bpe_50k.json"


def bpe_path() -> str:
    from tuplescout import _tokenizer_assets

    return _tokenizer_assets.path(BPE_FILE)


def op1_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_dedup.suffix_dedup(table(spark, sf_dir, "documents"))


def op2_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.toxicity(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op3_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_join.jaccard_join(table(spark, sf_dir, "documents"))


def op4_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licences.licence_scan(table(spark, sf_dir, "documents"))


def op5_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.encode_digests(table(spark, sf_dir, "documents"), bpe_path())


def op6_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.quality(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op7_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(table(spark, sf_dir, "documents"))


def op8_chat(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chat.chat_digests(table(spark, sf_dir, "conversations"))


def op9_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup.exact_dedup(table(spark, sf_dir, "documents"))


def op10_fingerprint(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprints.fingerprint(table(spark, sf_dir, "documents"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_suffix_dedup, op2_toxicity, op3_jaccard_join, op4_license_scan, op5_bpe, op6_quality, op7_mix, op8_chat, op9_exact_dedup, op10_fingerprint)}


def oracle_sql() -> dict[str, str]:
    return {
        "op4_license_scan": licences.oracle(),
        "op7_mix": mixing.ORACLE,
        "op8_chat": chat.ORACLE,
        "op9_exact_dedup": exact_dedup.ORACLE,
    }
