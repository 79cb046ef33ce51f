"""Streams over the events: windows, late rows, joins, duplicates, state and upserts.

The events are laid out as files in the shared folder and read with ``availableNow``; results
go to Parquet files there, with the checkpoint beside them.  A last row far in the future moves
the watermark past all windows, so each stream's result equals that of the batch.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from keyset.shared import new_path

SCHEMA = "event_id long, ts timestamp, user_id long, event_type string, value double"
FAR = "2100-01-01 00:00:00"


def batch(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/events.parquet").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type", "value")


def end(spark: SparkSession) -> DataFrame:
    """The row that closes all windows; no result shows it."""
    return spark.range(1).select(F.lit(-1).cast("long").alias("event_id"), F.lit(FAR).cast("timestamp").alias("ts"), F.lit(-1).cast("long").alias("user_id"), F.lit("end").alias("event_type"), F.lit(0.0).alias("value"))


def stream(spark: SparkSession, parts: list[DataFrame], files: int | None = None) -> DataFrame:
    """A stream of written parts in their order; ``files``: so many files a batch."""
    path = new_path(spark, "arrivals")
    for p in parts:
        p.coalesce(1).write.mode("append").parquet(path) if files else p.write.mode("append").parquet(path)
    reader = spark.readStream.schema(SCHEMA)
    return (reader.option("maxFilesPerTrigger", files) if files else reader).parquet(path)


def run(df: DataFrame, mode: str = "append"):
    """(result table, the finished query): the stream until its input is used up."""
    spark, out = df.sparkSession, new_path(df.sparkSession, "stream")
    q = df.writeStream.format("parquet").option("path", out).option("checkpointLocation", new_path(spark, "progress")).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(df.schema).parquet(out), q


def _windowed(size: str, slide: str | None = None) -> Callable:
    def f(spark: SparkSession, sf_dir: str) -> DataFrame:
        s = stream(spark, [batch(spark, sf_dir), end(spark)]).withWatermark("ts", "1 hour")
        w = s.groupBy(F.window("ts", size, slide) if slide else F.window("ts", size), "event_type").agg(F.count(F.lit(1)).alias("n"))
        out, _ = run(w.select(F.col("window.start").alias("start"), "event_type", "n"))
        return out.where("event_type <> 'end'").select(F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "event_type", "n")

    return f


def sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A user's events with gaps under six hours."""
    s = stream(spark, [batch(spark, sf_dir), end(spark)]).withWatermark("ts", "1 hour")
    w = s.groupBy(F.session_window("ts", "6 hours"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    out, _ = run(w.select(F.col("session_window.start").alias("start"), "user_id", "n"))
    return out.where("user_id >= 0").select("user_id", F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n")


def late(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The later half of the events arrives first: rows behind the watermark are dropped and counted."""
    events = batch(spark, sf_dir)
    middle = events.agg(F.percentile("event_id", 0.5).cast("long").alias("m")).first()["m"] or 0
    by_time = F.col("event_id") > middle
    s = stream(spark, [events.where(by_time), events.where(~by_time), end(spark)], files=1).withWatermark("ts", "1 hour")
    out, q = run(s.groupBy(F.window("ts", "1 hour"), "event_type").agg(F.count(F.lit(1)).alias("n")).select("event_type", "n"))
    dropped = sum(o["numRowsDroppedByWatermark"] for p in q.recentProgress for o in p["stateOperators"])
    total = out.where("event_type <> 'end'").agg(F.coalesce(F.sum("n"), F.lit(0)).alias("counted"))
    return total.select("counted", F.lit(dropped).cast("long").alias("groups_dropped"), (F.col("counted") <= events.count()).alias("bounded"))


def static_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every event with the segment of its customer."""
    customers = spark.read.parquet(f"{sf_dir}/customer.parquet").select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
    out, _ = run(stream(spark, [batch(spark, sf_dir)]).join(customers, "user_id").select("event_id", "c_mktsegment"))
    return out


def interval_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Clicks within an hour of a view of the same user; both sides keep an hour of state."""
    s = stream(spark, [batch(spark, sf_dir), end(spark)])
    a = s.where("event_type = 'view'").select(F.col("event_id").alias("view_id"), F.col("user_id").alias("a_user"), F.col("ts").alias("a_ts")).withWatermark("a_ts", "1 hour")
    b = s.where("event_type = 'click'").select(F.col("event_id").alias("click_id"), F.col("user_id").alias("b_user"), F.col("ts").alias("b_ts")).withWatermark("b_ts", "1 hour")
    out, _ = run(a.join(b, F.expr("a_user = b_user and b_ts >= a_ts and b_ts <= a_ts + interval 1 hour")).select("view_id", "click_id"))
    return out


def dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every event arrives twice; the second is dropped inside the watermark."""
    events = batch(spark, sf_dir)
    s = stream(spark, [events, events]).withWatermark("ts", "400 days").dropDuplicatesWithinWatermark(["event_id"])
    return run(s.select("event_id", "event_type"))[0]


def flips(spark: SparkSession, sf_dir: str, df_max: int = 8) -> DataFrame:
    """Terms by the documents that arrive peer by peer: the batch in which a term turns from selective to broad."""
    from keyset.functions.text import arrays

    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").where("doc_id is not null")
    path = new_path(spark, "arrivals")
    for i in range(4):
        docs.where(F.pmod("doc_id", F.lit(4)) == i).select("doc_id", "text").coalesce(1).write.mode("append").parquet(path)
    s = spark.readStream.schema("doc_id long, text string").option("maxFilesPerTrigger", 1).parquet(path)

    def step(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        (before,) = state.get if state.exists else (0,)
        now = before + sum(len(f) for f in frames)
        state.update((now,))
        if before <= df_max < now:
            yield pd.DataFrame({"term": [key[0]], "df": [now]})

    terms = arrays(s).select("doc_id", F.explode(F.array_distinct("terms")).alias("term"))  # a document is one row, so no state is needed for this
    flipped = terms.groupBy("term").applyInPandasWithState(step, "term string, df long", "df long", "append", GroupStateTimeout.NoTimeout)
    out, _ = run(flipped)
    return out.select("term")


def upsert(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Counts by event type, kept up to date by merging every batch into the table of the batch before."""
    events = batch(spark, sf_dir)
    s = stream(spark, [events.where(F.col("event_id") % 2 == 0), events.where(F.col("event_id") % 2 == 1)], files=1)
    kept: dict[int, str] = {}
    root = new_path(spark, "upsert")

    def merge(rows: DataFrame, number: int) -> None:
        fresh = rows.groupBy("event_type").agg(F.count(F.lit(1)).alias("n"), F.max("event_id").alias("last"))
        if kept:  # a batch that runs again starts from the same table and writes the same one
            fresh = fresh.unionByName(spark.read.parquet(kept[max(k for k in kept if k < number)])).groupBy("event_type").agg(F.sum("n").alias("n"), F.max("last").alias("last"))
        fresh.write.mode("overwrite").parquet(f"{root}/{number}")
        kept[number] = f"{root}/{number}"

    q = s.writeStream.foreachBatch(merge).option("checkpointLocation", new_path(spark, "progress")).trigger(availableNow=True).start()
    q.awaitTermination()
    if not kept:
        return events.groupBy("event_type").agg(F.count(F.lit(1)).alias("n"), F.max("event_id").alias("last"))
    return spark.read.parquet(kept[max(kept)])


TIME = "strftime({}, '%Y-%m-%d %H:%M:%S')"
Q = {
    "op_stream_tumbling": (_windowed("1 hour"), f"select {TIME.format('time_bucket(interval 1 hour, ts)')} as start, event_type, count(*) as n from events group by all"),
    "op_stream_sliding": (_windowed("6 hours", "2 hours"), f"select {TIME.format('start')} as start, event_type, count(*) as n from (select event_type, unnest([b, b - interval 2 hour, b - interval 4 hour]) as start from (select event_type, ts, time_bucket(interval 2 hour, ts) as b from events)) group by all"),
    "op_stream_session": (sessions, f"select user_id, {TIME.format('min(ts)')} as start, count(*) as n from (select *, sum(fresh) over (partition by user_id order by ts, event_id) as s from (select *, case when ts - lag(ts) over (partition by user_id order by ts, event_id) < interval 6 hour then 0 else 1 end as fresh from events)) group by user_id, s"),
    "op_stream_late": (late, None),
    "op_stream_static_join": (static_join, "select event_id, c_mktsegment from events join customer on user_id = c_custkey"),
    "op_stream_interval_join": (interval_join, "select a.event_id as view_id, b.event_id as click_id from events a join events b on a.user_id = b.user_id and a.event_type = 'view' and b.event_type = 'click' and b.ts >= a.ts and b.ts <= a.ts + interval 1 hour"),
    "op_stream_dedup": (dedup, "select event_id, event_type from events"),
    "op_stream_state": (flips, r"select term from (select distinct doc_id, unnest(regexp_extract_all(lower(text), '[\p{L}\p{N}]+')) as term from documents) group by term having count(*) > 8"),
    "op_stream_foreachbatch": (upsert, "select event_type, count(*) as n, max(event_id) as last from events group by event_type"),
}
