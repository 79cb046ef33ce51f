"""Names, queries and SQL of everything that this package registers."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from keyset.functions import tables
from keyset.operators import catalogue, relational
from keyset.plans import methods, workloads
from keyset.sources import roundtrip, zipf_source
from keyset.streaming import events, growth

ALL = methods.Q | workloads.Q | relational.Q | catalogue.Q | tables.Q | roundtrip.Q | zipf_source.Q | events.Q | growth.Q


def entry(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ALL["r10_ranked_forward"][0](spark, sf_dir)


def queries() -> dict:
    return {name: f for name, (f, _) in ALL.items()}


def oracle_sql() -> dict[str, str]:
    return {name: sql() if callable(sql) else sql for name, (_, sql) in ALL.items() if sql}
