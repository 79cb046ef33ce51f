"""A Python data source of power-law frequencies: rank and round(c * rank ** -a), made in ranges of ranks."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from keyset.functions import text, zipf
from keyset.shared import stage


class Ranks(InputPartition):
    def __init__(self, first: int, last: int):
        self.first, self.last = first, last


class ZipfReader(DataSourceReader):
    def __init__(self, options: dict):
        self.n, self.parts = int(options.get("ranks", 1000)), int(options.get("partitions", 4))
        self.a, self.c = float(options.get("a", 1.0)), float(options.get("c", 1e6))
        if self.n < 0 or self.parts < 1:
            raise ValueError("ranks must not be negative, partitions at least 1")

    def partitions(self) -> list[InputPartition]:
        edges = [self.n * i // self.parts for i in range(self.parts + 1)]
        return [Ranks(lo + 1, hi) for lo, hi in zip(edges, edges[1:], strict=False)]

    def read(self, partition: Ranks) -> Iterator[pa.RecordBatch]:
        import numpy as np

        for lo in range(partition.first, partition.last + 1, 65_536):
            rank = np.arange(lo, min(lo + 65_536, partition.last + 1), dtype=np.int64)
            freq = np.floor(self.c * rank.astype(float) ** -self.a + 0.5).astype(np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(rank), pa.array(freq)], names=["rank", "freq"])


class ZipfSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "zipf"

    def schema(self) -> str:
        return "rank long, freq long"

    def reader(self, schema) -> ZipfReader:
        return ZipfReader(self.options)


def frequencies(spark: SparkSession, a: float, c: float, ranks: int, partitions: int = 4) -> DataFrame:
    spark.dataSource.register(ZipfSource)
    return spark.read.format("zipf").option("a", a).option("c", c).option("ranks", ranks).option("partitions", partitions).load()


def beside_measured(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The source's frequencies for the ranks of the documents' terms, beside the measured ones: a row for each distinct frequency."""
    cf = text.tokens(spark.read.parquet(f"{sf_dir}/documents.parquet")).groupBy("term").agg(F.count(F.lit(1)).alias("cf"))
    ranks = stage(zipf.ranked(cf), "ranks")
    most = ranks.agg(F.max("freq"), F.max("rank")).first()
    given = frequencies(spark, 1.1, float(most[0] or 0), most[1] or 0)
    return given.join(ranks.withColumnRenamed("freq", "measured").withColumnRenamed("n", "terms"), "rank").select("rank", "freq", "measured", "terms")


SQL = """with h as (select cf, count(*) as n from (select term, count(*) as cf from (select unnest(regexp_extract_all(lower(text), '[\\p{L}\\p{N}]+')) as term from documents) group by term) group by cf),
r as (select cf, n, cast(coalesce(sum(n) over (order by cf desc rows between unbounded preceding and 1 preceding), 0) + 1 as bigint) as rank from h)
select rank, cast(floor((select max(cf) from h)::double * pow(rank::double, -1.1) + 0.5) as bigint) as freq, cf as measured, n as terms from r"""
Q = {"op_datasource_zipf": (beside_measured, SQL)}
