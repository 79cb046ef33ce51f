"""Sinks and sources: tables written to the shared folder and read back with a declared schema."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from keyset.shared import new_path


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def csv(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = _table(spark, sf_dir, "nation")
    df.write.option("header", True).csv(path := new_path(spark, "csv"))
    return spark.read.schema(df.schema).option("header", True).csv(path).select(*[F.col(c).cast("long").alias(c) if t == "int" else c for c, t in df.dtypes])


def json(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = _table(spark, sf_dir, "events").select("event_id", "user_id", "event_type", "value")
    df.write.json(path := new_path(spark, "json"))
    return spark.read.schema(df.schema).json(path)


def orc(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = _table(spark, sf_dir, "region").select(F.col("r_regionkey").cast("long").alias("r_regionkey"), "r_name")
    df.write.orc(path := new_path(spark, "orc"))
    return spark.read.schema(df.schema).orc(path)


def text(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Texts with white space as single spaces, a line each."""
    lines = _table(spark, sf_dir, "documents").select(F.trim(F.regexp_replace("text", r"[ \t\n\r\x0B\f]+", " ")).alias("value"))
    lines.write.text(path := new_path(spark, "text"))
    return spark.read.text(path).agg(F.count(F.lit(1)).alias("lines"), F.sum(F.length("value")).alias("chars"))


def partitioned(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A folder for each event type; the filter reads one of them."""
    _table(spark, sf_dir, "events").select("event_id", "value", "event_type").repartition("event_type").write.partitionBy("event_type").parquet(path := new_path(spark, "parts"))
    return spark.read.schema("event_id long, value double, event_type string").parquet(path).where("event_type = 'click'").select("event_id", "value")


def bucketed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Line items in 16 buckets of the part; a look-up reads one bucket."""
    path = new_path(spark, "buckets")
    name = "lookup_" + path.rsplit("-", 1)[1]
    _table(spark, sf_dir, "lineitem").select("l_partkey", "l_orderkey", "l_quantity").repartition(16, "l_partkey").write.bucketBy(16, "l_partkey").sortBy("l_partkey").option("path", path).saveAsTable(name)
    return spark.table(name).where("l_partkey = 17").select("l_orderkey", "l_quantity")


Q = {
    "op_csv_roundtrip": (csv, "select * replace (n_nationkey::bigint as n_nationkey, n_regionkey::bigint as n_regionkey) from nation"),
    "op_json_roundtrip": (json, "select event_id, user_id, event_type, value from events"),
    "op_orc_roundtrip": (orc, "select r_regionkey::bigint as r_regionkey, r_name from region"),
    "op_text_roundtrip": (text, r"select count(*) as lines, cast(sum(length(trim(regexp_replace(text, '[ \t\n\r\x0B\f]+', ' ', 'g')))) as bigint) as chars from documents"),
    "op_partitioned_sink": (partitioned, "select event_id, value from events where event_type = 'click'"),
    "op_bucketed_lookup": (bucketed, "select l_orderkey, l_quantity from lineitem where l_partkey = 17"),
}
