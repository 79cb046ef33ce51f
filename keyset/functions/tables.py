"""Functions in Arrow batches: a scalar, an aggregate, a table function, a batch map."""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import DoubleType, LongType, StringType, StructField, StructType

from keyset.functions import text


@pandas_udf(DoubleType())
def top_three(values: pd.Series) -> float:
    """Sum of the three largest values of a group."""
    return float(values.nlargest(3).sum())


@udtf(returnType=StructType([StructField("key", StringType()), StructField("size", LongType())]))
class Combinations:
    """Every subset of up to s_max of a query's distinct terms, as sorted keys."""

    def eval(self, terms: list, s_max: int):
        own = sorted({t for t in terms or [] if t is not None})
        for size in range(1, s_max + 1):
            for chosen in combinations(own, size):
                yield " ".join(chosen), size


def stems(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Stems of the distinct words of the parts' names, joined back to the occurrences."""
    from keyset.functions.stem import stem

    occ = spark.read.parquet(f"{sf_dir}/part.parquet").select("p_partkey", F.explode(F.split(F.lower("p_name"), " ")).alias("term"))
    return occ.join(occ.select("term").distinct().withColumn("stem", stem("term")), "term").groupBy("stem").agg(F.count(F.lit(1)).alias("n"))


def best_three(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/orders.parquet").groupBy("o_custkey").agg(F.round(top_three("o_totalprice"), 2).alias("best"))


def key_combinations(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = spark.newSession()
    own.udtf.register("key_combinations", Combinations)
    own.read.parquet(f"{sf_dir}/part.parquet").createOrReplaceTempView("part")
    return own.sql("select k.size, k.key, count(*) as n from (select split(lower(concat_ws(' ', p_name, p_type)), ' ') as terms from part) t, lateral key_combinations(t.terms, 3) k group by k.size, k.key")


def windows(spark: SparkSession, sf_dir: str, width: int = 20) -> DataFrame:
    """How many windows of ``width`` terms a document has, counted batch by batch."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            n = pc.list_value_length(b.column("terms")).cast(pa.int64())
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pc.if_else(pc.equal(n, 0), 0, pc.max_element_wise(pc.subtract(n, width - 1), 1))], names=["doc_id", "windows"])

    return text.arrays(spark.read.parquet(f"{sf_dir}/documents.parquet")).mapInArrow(run, "doc_id long, windows long")


Q = {
    "op_udf_stem": (stems, None),
    "op_udaf_topk": (best_three, "select o_custkey, round(sum(o_totalprice), 2) as best from (select *, row_number() over (partition by o_custkey order by o_totalprice desc) as n from orders) where n <= 3 group by o_custkey"),
    "op_udtf_combinations": (key_combinations, "with t as (select distinct p_partkey, unnest(string_split(lower(p_name || ' ' || p_type), ' ')) as term from part) select 1::bigint as size, term as key, count(*) as n from t group by term union all select 2, x.term || ' ' || y.term, count(*) from t x join t y using (p_partkey) where x.term < y.term group by 2 union all select 3, x.term || ' ' || y.term || ' ' || z.term, count(*) from t x join t y using (p_partkey) join t z using (p_partkey) where x.term < y.term and y.term < z.term group by 2"),
    "op_map_arrow_windows": (windows, r"select doc_id, case when n = 0 then 0 else greatest(n - 19, 1) end as windows from (select doc_id, coalesce(len(regexp_extract_all(lower(text), '[\p{L}\p{N}]+')), 0) as n from documents)"),
}
