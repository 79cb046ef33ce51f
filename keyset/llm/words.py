"""Small helpers that several operators share."""

from __future__ import annotations

from collections.abc import Callable, Iterable

import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keyset.shared import stage


class Memo(dict):
    """Word-level cache in two generations, so that a worker's memory stays bounded.

    ``fill(words)`` gets the words that are missing, many at a time.  When the young
    generation holds ``limit`` words it becomes the old one; words still in use move back.
    """

    def __init__(self, fill: Callable[[list], Iterable], limit: int = 250_000):
        super().__init__()
        self.fill, self.limit, self.old = fill, limit, {}

    def load(self, words: Iterable) -> None:
        wanted = dict.fromkeys(words)
        new = [w for w in wanted if w not in self]
        if not new:
            return
        if len(self) > self.limit:
            self.old = dict(self)
            self.clear()
            new = list(wanted)
        ask = []
        for w in new:
            if (v := self.old.get(w)) is not None:
                self[w] = v
            else:
                ask.append(w)
        if ask:
            self.update(zip(ask, self.fill(ask), strict=True))


class HashOf(dict):
    """64-bit hashes of byte words; made anew by each task, as workers outlive it."""

    def __missing__(self, word: bytes) -> int:
        if len(self) > 200_000:
            self.clear()
        h = self[word] = xxhash.xxh3_64_intdigest(word)
        return h


def id_text(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Only the two columns that are used, a null text as the empty text."""
    return docs.select(F.col(id_col).cast("long").alias(id_col), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias(text_col))


def trim() -> None:
    """Gives a worker's free memory back to the system: the next task may be another operator's."""
    import ctypes

    import pyarrow as pa

    pa.default_memory_pool().release_unused()
    if hasattr(libc := ctypes.CDLL(None), "malloc_trim"):
        libc.malloc_trim(0)


KEY = "__row_key"


def row_keys(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``docs`` with a KEY that tells texts apart: the id where one row has it, else a number above 2**62 from id and text.

    So rows without an id, and different texts that share one, are documents of their own, and
    only rows with equal id and text have one key.  Ids that occur once, which most do, are their own keys.
    """
    long_id = F.col(id_col).cast("long")
    again = docs.select(long_id.alias("__id")).where("__id is not null").groupBy("__id").count().where("count > 1").select("__id")
    again = stage(again, "again")  # written first: its size is known, so the texts are not shuffled to meet a few ids
    made = F.lit(1 << 62).bitwiseOR(F.shiftrightunsigned(F.xxhash64(F.coalesce(long_id, F.lit(-1)), F.coalesce(F.col(text_col).cast("string"), F.lit(""))), 2))
    marked = docs.join(again, long_id == F.col("__id"), "left")
    return marked.withColumn(KEY, F.when(long_id.isNull() | F.col("__id").isNotNull(), made).otherwise(long_id)).drop("__id")


def table(spark, sf_dir: str, name: str, *cols: str) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*cols) if cols else df
