"""Tables that every executor can read: written to the folder in ``spark.checkpoint.dir``.

A written table cuts lineage and survives lost executors; nothing here uses machine-local
storage on a cluster.  Only where the setting is absent (tests, ``local[*]``) an own folder
is made once per application.
"""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_own: dict[str, str] = {}


def shared_dir(spark: SparkSession) -> str:
    """The folder shared by driver and executors."""
    sc = spark.sparkContext
    folder = spark.conf.get("spark.checkpoint.dir", None) or sc.getConf().get("spark.checkpoint.dir")
    if folder:
        return folder.rstrip("/")
    if sc.applicationId not in _own:
        if not sc.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        _own[sc.applicationId] = "file://" + tempfile.mkdtemp(prefix="keyset-")
        sc.setCheckpointDir(_own[sc.applicationId])
    return _own[sc.applicationId]


def new_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex[:12]}"


#: Rows that a Python worker gets at once: they may be whole documents.
BATCH, BATCH_ROWS = "spark.sql.execution.arrow.maxRecordsPerBatch", 2_000


def stage(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` to the shared folder and return the table read back."""
    spark, path = df.sparkSession, new_path(df.sparkSession, name)
    given = spark.conf.get(BATCH)
    spark.conf.set(BATCH, str(min(BATCH_ROWS, int(given)) if int(given) > 0 else BATCH_ROWS))
    try:
        df.write.parquet(path)
    finally:
        spark.conf.set(BATCH, given)
    out = spark.read.schema(df.schema).parquet(path)
    out._staged_path = path  # noqa: SLF001
    return out


def spread(df: DataFrame) -> DataFrame:
    """``df`` itself, or dealt over all cores where its files give fewer splits than there are cores."""
    cores = df.sparkSession.sparkContext.defaultParallelism
    return df if df.rdd.getNumPartitions() >= cores else df.repartition(cores)


def drop(*tables: DataFrame) -> None:
    """Delete staged tables that no later step reads."""
    for table in tables:
        spark, path = table.sparkSession, table._staged_path  # noqa: SLF001
        jvm = spark.sparkContext._jvm  # noqa: SLF001
        where = jvm.org.apache.hadoop.fs.Path(path)
        where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)  # noqa: SLF001


def release(spark: SparkSession) -> None:
    """Let the driver's context cleaner delete shuffle files of plans that are over."""
    import gc
    import time

    for _ in range(2):  # the first round frees plans, the second what they held
        gc.collect()
        spark.sparkContext._jvm.System.gc()  # noqa: SLF001
        time.sleep(0.4)
