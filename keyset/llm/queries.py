"""The registered queries of the training-data operators and their SQL."""

from __future__ import annotations

from keyset import _tokenizer_assets as public
from pyspark.sql import DataFrame, SparkSession

from keyset.llm import bpe, fingerprints, lattice_lm, matroska, neardup, packing, quality, suffixes, warc, wrappers
from keyset.llm.words import table

MULTI, PLAIN, RANKS = public.path("byte_bpe_multi_50k.tiktoken"), public.path("byte_bpe_50k.json"), public.path("byte_bpe_50k.tiktoken")


def op1_weak_labels(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.classify(table(spark, sf_dir, "documents", "doc_id", "text"), table(spark, sf_dir, "labels"))


def op2_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.digest(table(spark, sf_dir, "documents", "doc_id", "text"), MULTI, public.PATTERN)


def op3_matroska(spark: SparkSession, sf_dir: str) -> DataFrame:
    return matroska.round_trip(table(spark, sf_dir, "documents", "doc_id", "text"))


def op4_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.round_trip(table(spark, sf_dir, "pages"))


def op5_hamming_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neardup.near_duplicates(table(spark, sf_dir, "documents", "doc_id", "text"), n=4, percent=80)


def op6_prefix_doubling(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffixes.duplicates(table(spark, sf_dir, "documents", "doc_id", "text"), threshold=50)


def op7_piecewise_hashing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprints.edits(table(spark, sf_dir, "documents", "doc_id", "text"))


def op8_lattice_lm(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lattice_lm.score(table(spark, sf_dir, "documents", "doc_id", "text"), MULTI, public.PATTERN)


def op9_wrapper_induction(spark: SparkSession, sf_dir: str) -> DataFrame:
    return wrappers.main_text(table(spark, sf_dir, "pages"))


def op10_curve_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(table(spark, sf_dir, "documents", "doc_id", "text"), PLAIN, public.PATTERN, context=1024, end_id=0, ranks_path=RANKS)


def queries() -> dict:
    return {f.__name__: f for f in (op1_weak_labels, op2_byte_bpe, op3_matroska, op4_warc, op5_hamming_join, op6_prefix_doubling, op7_piecewise_hashing, op8_lattice_lm, op9_wrapper_induction, op10_curve_packing)}


def oracle_sql() -> dict[str, str]:
    return {}
