"""A corpus pipeline of four operators: quality, near duplicates, repeated passages, packing."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from keyset.llm import neardup, packing, quality, suffixes
from keyset.llm.queries import PLAIN, RANKS, public
from keyset.llm.words import KEY, row_keys, trim
from keyset.shared import new_path


def quality_classifier(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the scorer of posterior labels takes for good and not toxic."""
    return quality.keep_good(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies: five-word shingles, similarity 0.8 or more; one row of repeated ones.

    Rows without an id are documents like others; of a group the one with the smallest id stays.
    """
    keyed = row_keys(docs)
    kept = neardup.near_duplicates(keyed, n=5, percent=80, id_col=KEY).where("kept").select(KEY).distinct()
    stay = keyed.join(kept, KEY, "left_semi")
    unnamed = F.col(KEY) >= 1 << 62  # only such keys can be of several rows
    return stay.where(~unnamed).unionByName(stay.where(unnamed).dropDuplicates([KEY])).select(*docs.columns)


def repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without what repeats from a document of smaller id; a character that is cut in part goes.

    Rows without an id, and texts that share an id, come after all others.
    """
    names, schema, keyed = docs.columns, docs.schema, row_keys(docs)
    cut = suffixes.duplicates(keyed, threshold=50, id_col=KEY, with_text=True).select(F.col(KEY).alias("__cut"), "n_removed", F.col("kept").alias("__kept"))
    changed = cut.where("n_removed > 0").dropDuplicates(["__cut"])

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            texts = [t if k is None else bytes(k).decode("utf-8", "ignore") for t, k in zip(f["text"], f["__kept"], strict=True)]
            out = f[names].copy()
            out["text"], out["n_chars"] = texts, [None if t is None else len(t) for t in texts]
            yield out
        trim()

    joined = keyed.join(changed.select("__cut", "__kept"), F.col(KEY) == F.col("__cut"), "left")
    return joined.select(*names, "__kept").mapInPandas(run, schema)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sequences of 1024 tokens along the Hilbert curve."""
    return packing.pack(docs, PLAIN, public.PATTERN, context=1024, end_id=0, ranks_path=RANKS)


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("quality classifier", quality_classifier), ("MinHash near-dedup", near_duplicates), ("suffix-array dedup", repeated_passages), ("packing", pack),
]
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the documents; each result is written and read again."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, stage in STAGES:
        made = stage(spark, docs, sf_dir)
        made.write.parquet(path := new_path(spark, "stage"))
        docs = spark.read.schema(made.schema).parquet(path)
    return docs
