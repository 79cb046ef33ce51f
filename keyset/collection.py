"""The engine for users: build an index over a table of theirs, save it, load it, search it.

    index = KeySetIndex.build(docs, stop=("en",), stem=True)
    index.save("/shared/index")
    KeySetIndex.load(spark, "/shared/index").search("words to look for", k=10)

Documents and queries go through the same preparation: tokens, stop words by language, stems,
very frequent terms.  Defined cases: null or empty texts have no terms and are found by nothing;
a query without an indexed term has no results; rows without an id are left out.
"""

from __future__ import annotations

import json
from dataclasses import asdict, dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from keyset.config import IndexParams, params_from
from keyset.functions import text
from keyset.operators import index as ix
from keyset.operators.growth import ingest
from keyset.operators.levels import RUNS, Levels, Part, build, run_table
from keyset.shared import spread, stage


@dataclass
class KeySetIndex:
    levels: Levels
    stop: tuple[str, ...] = ()
    stem: bool = False

    @property
    def params(self) -> IndexParams:
        return self.levels.params

    @classmethod
    def build(cls, docs: DataFrame, params: IndexParams | None = None, stop: tuple[str, ...] = (), stem: bool = False, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> KeySetIndex:
        """An index over texts; without ``params`` the settings follow from the number of documents and words."""
        some = spread(docs.where(F.col(id_col).isNotNull()))
        return cls.from_items(text.prepared(some, stop, stem, id_col, text_col, lang_col), params, stop, stem)

    @classmethod
    def from_items(cls, items: DataFrame, params: IndexParams | None = None, stop: tuple[str, ...] = (), stem: bool = False) -> KeySetIndex:
        """An index over any (doc_id, terms array) table: baskets, attributes, histories."""
        words = stage(items.select(F.col("doc_id").cast("long").alias("doc_id"), "terms"), "items")
        if params is None:
            m = words.agg(F.count(F.lit(1)), F.coalesce(F.sum(F.size("terms")), F.lit(0))).first()
            params = params_from(m[0], m[1])
        runs = run_table(items.sparkSession, [(0, params.n_peers, params.df_max, params.f_very)])
        return cls(build(words, runs, params), tuple(stop), stem)

    def add(self, docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> KeySetIndex:
        """The index with more documents, those of a new peer: only what they touch is made (operators/growth.py)."""
        some = spread(docs.where(F.col(id_col).isNotNull()))
        items = stage(text.prepared(some, self.stop, self.stem, id_col, text_col, lang_col), "items")
        return KeySetIndex(ingest(self.levels, items).levels, self.stop, self.stem)

    def lists(self, keys: DataFrame | None = None) -> DataFrame:
        """(key, doc_id, score, place): the stored lists of all keys, or of the given (run, key); broad ones are cut by ``truncate_by``."""
        post = ix.postings(self.levels, tuple(p.size for p in self.levels.parts), wanted=keys)
        return ix.truncate(post, self.levels, self.params.truncate_by)

    def search_many(self, queries: DataFrame, k: int = 20, query_col: str = "query_id", text_col: str = "text", maximal: bool = False) -> DataFrame:
        """(query_id, rank, doc_id, score): the union of the lists of the keys that a query finds, ranked by BM25 over its terms.

        ``maximal``: only keys that no other found key contains are fetched.
        """
        terms = text.prepared(queries, self.stop, self.stem, query_col, text_col).toDF("query_id", "terms")
        known = self.levels.vocab.select("term").distinct()
        chosen = terms.select("query_id", F.explode(F.array_distinct("terms")).alias("term")).join(known, "term").groupBy("query_id").agg(F.collect_list("term").alias("terms"))
        chosen = stage(chosen, "queries")
        found = stage(ix.lattice(chosen, self.levels, max(p.size for p in self.levels.parts)), "found")
        lists = self.lists(found.select("run", "key").distinct())
        fetched = ix.fetch(ix.frontier(found) if maximal else found, lists)
        return ix.ranked(fetched, chosen, self.levels, k).select("query_id", "rank", "doc_id", "score")

    def search(self, query: str, k: int = 20) -> DataFrame:
        """(rank, doc_id, score) of one query."""
        one = self.levels.keys.sparkSession.createDataFrame([(0, query)], "query_id long, text string")
        return self.search_many(one, k).drop("query_id")

    def save(self, path: str) -> None:
        """Tables below ``path``; a saved index is overwritten."""
        lv, spark = self.levels, self.levels.keys.sparkSession
        for name in ("runs", "arr", "vocab", "keys", "very", *(["numbers"] if lv.numbers is not None else [])):
            getattr(lv, name).write.mode("overwrite").parquet(f"{path}/{name}")
        for p in lv.parts:
            p.docs.write.mode("overwrite").parquet(f"{path}/docs-{p.size}")
            if p.names is not None:
                p.names.write.mode("overwrite").parquet(f"{path}/names-{p.size}")
        about = {"params": asdict(self.params), "stop": list(self.stop), "stem": self.stem, "parts": [[p.size, list(p.by), p.names is not None] for p in lv.parts], "numbers": lv.numbers is not None}
        spark.createDataFrame([(json.dumps(about),)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/about")

    @classmethod
    def load(cls, spark: SparkSession, path: str) -> KeySetIndex:
        about = json.loads(spark.read.text(f"{path}/about").first()["value"])
        read = lambda name: spark.read.parquet(f"{path}/{name}")
        parts = [Part(size, read(f"docs-{size}"), read(f"names-{size}") if named else None, tuple(by)) for size, by, named in about["parts"]]
        return cls(Levels(IndexParams(**about["params"]), spark.read.schema(RUNS).parquet(f"{path}/runs"), read("arr"), read("vocab"), read("keys"), parts, read("numbers") if about["numbers"] else None, read("very")), tuple(about["stop"]), about["stem"])
