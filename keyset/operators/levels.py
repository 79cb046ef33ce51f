"""Keys, level by level.

Several settings are built in one plan: ``runs`` has a row for each (number of peers, df_max,
f_very), and every grouping key includes the run.  A level combines only what the level before
found to be too common; windows are made inside the rows of documents, so no positional pair
is shuffled, and only distinct (document, key) rows are.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from keyset.config import IndexParams
from keyset.functions.text import arrays
from keyset.operators.expand import expanded
from keyset.shared import spread, stage

RUNS = "run int, n_peers int, df_max int, f_very long"
#: Broad pairs up to this number (16 MB of codes) are sent to all workers; more are joined.
WIDE_AT_MOST = 2_000_000


@dataclass
class Part:
    """Documents of the keys of one size, by number where there are names: docs(run, *by, doc_id, peer_id), names(run, *by, key)."""

    size: int
    docs: DataFrame
    names: DataFrame | None = None
    by: tuple[str, ...] = ("key",)
    #: The broad occurrences that keys of two terms are made of: (run, doc_id, peer_id, pos, num).
    marks: DataFrame | None = None

    def rows(self, wanted: DataFrame | None = None) -> DataFrame:
        """(run, size, key, doc_id, peer_id), of the wanted (run, key) only where these are given."""
        docs, names = self.docs, self.names
        if wanted is not None:
            if names is None:
                docs = docs.join(wanted, ["run", "key"], "left_semi")
            else:
                names = names.join(wanted, ["run", "key"], "left_semi")
        if names is not None:
            docs = docs.join(names, ["run", *self.by])
        return docs.select("run", F.lit(self.size).alias("size"), "key", "doc_id", "peer_id")


@dataclass
class Levels:
    """arr(run, doc_id, peer_id, terms), vocab(run, term, cf, df), keys(run, key, size, df, class), and the documents of the keys by size."""

    params: IndexParams
    runs: DataFrame
    arr: DataFrame
    vocab: DataFrame
    keys: DataFrame
    parts: list[Part] = field(default_factory=list)
    #: What later batches need (growth.py): the numbers (term, number) in codes, and the terms (run, term) that the build dropped.
    numbers: DataFrame | None = None
    very: DataFrame | None = None

    @property
    def occ(self) -> DataFrame:
        """(run, doc_id, peer_id, pos, term)."""
        return self.arr.select("run", "doc_id", "peer_id", F.posexplode("terms").alias("pos", "term"))

    @property
    def doc_keys(self) -> DataFrame:
        """(run, size, key, doc_id, peer_id): all keys with their documents."""
        return self.documents_of()

    def documents_of(self, wanted: DataFrame | None = None, sizes: tuple[int, ...] | None = None) -> DataFrame:
        """The documents of all keys, or of the wanted (run, key): then only these are looked up, by their numbers."""
        out = None
        for p in self.parts:
            if sizes is None or p.size in sizes:
                out = p.rows(wanted) if out is None else out.unionByName(p.rows(wanted))
        return out

    def run(self, run: int = 0) -> Levels:
        pick = lambda t: t.where(F.col("run") == run)
        return Levels(self.params, pick(self.runs), pick(self.arr), pick(self.vocab), pick(self.keys), [Part(p.size, pick(p.docs), p.names, p.by) for p in self.parts], self.numbers, self.very)


def run_table(spark: SparkSession, rows: list[tuple[int, int, int, int]]) -> DataFrame:
    return spark.createDataFrame(rows, RUNS)


def tokenised(docs: DataFrame) -> DataFrame:
    """(doc_id, terms) written once; later steps read it."""
    return stage(arrays(spread(docs)), "tokens")


def without(rows: DataFrame, very: dict[int, list[str]]) -> DataFrame:
    """(run, doc_id, peer_id, terms) without the terms that a row's run drops: every worker has these and tests whole batches by hash."""
    gone = rows.sparkSession.sparkContext.broadcast(very)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sets = {r: pa.array(t, pa.string()) for r, t in gone.value.items()}
        for b in batches:
            lists, runs = b.column("terms"), b.column("run").to_numpy()
            flat, sizes = lists.flatten(), np.diff(lists.offsets.to_numpy())
            of = np.repeat(runs, sizes)
            stays = np.ones(len(flat), bool)
            for r in np.unique(runs):
                if r in sets:
                    mine = of == r
                    stays[mine] = ~pc.is_in(flat.filter(pa.array(mine)), value_set=sets[r]).to_numpy(zero_copy_only=False)
            ends = np.concatenate([[0], np.cumsum(stays)])[np.concatenate([[0], np.cumsum(sizes)])]
            terms = pa.ListArray.from_arrays(pa.array(ends, pa.int32()), flat.filter(pa.array(stays)))
            yield pa.RecordBatch.from_arrays([*(b.column(c) for c in ("run", "doc_id", "peer_id")), terms], names=["run", "doc_id", "peer_id", "terms"])

    return rows.select("run", "doc_id", "peer_id", "terms").mapInArrow(run, "run int, doc_id long, peer_id int, terms array<string>")


def by_run(very: DataFrame) -> dict[int, list[str]]:
    """The dropped terms on the driver: each has more than f_very occurrences, so a run has less than occurrences / f_very of them."""
    out: dict[int, list[str]] = {}
    for r in very.collect():
        out.setdefault(r["run"], []).append(r["term"])
    return out


def cleaned(docs: DataFrame, runs: DataFrame, p: IndexParams, numbers: DataFrame | None = None) -> tuple[DataFrame, DataFrame]:
    """(run, doc_id, peer_id, terms) without very frequent terms, and (run, term) of these.

    The very frequent terms go through the driver to every worker, and a hashed test of each token drops them.
    """
    few = F.broadcast(runs)
    base = (docs if "terms" in docs.columns else tokenised(docs)).withColumn("number", F.col("doc_id"))
    if numbers is not None:
        base = base.drop("number").join(numbers, "doc_id")
    # the last peer has what is over, so that a run of all n_peers covers every document
    base = base.withColumn("peer_id", F.least(F.floor(F.col("number") / p.docs_per_peer), F.lit(p.n_peers - 1)).cast("int"))
    own = base.join(few, F.col("peer_id") < F.col("n_peers")).select("run", "doc_id", "peer_id", "terms", "f_very")
    # a term is counted once for all runs in which the peers that hold it take part
    counts = base.join(few.agg(F.max("n_peers").alias("n_peers")), F.col("peer_id") < F.col("n_peers")).select("peer_id", F.explode("terms").alias("term")).groupBy("peer_id", "term").count()
    total = counts.join(few, F.col("peer_id") < F.col("n_peers")).groupBy("run", "f_very", "term").agg(F.sum("count").alias("n"))
    very = stage(total.where("n > f_very").select("run", "term"), "very")
    return without(own, by_run(very)), very


def classify(freq: DataFrame, runs: DataFrame) -> DataFrame:
    few = F.broadcast(runs.select("run", "df_max"))
    return freq.join(few, "run").withColumn("class", F.when(F.col("df") <= F.col("df_max"), "minimal").otherwise("broad")).drop("df_max")


def pair_rows(restricted: DataFrame, window: int) -> DataFrame:
    """(run, doc_id, peer_id, at, a, b): an occurrence of a broad term and a later one inside the window."""
    anchors = restricted.select("run", "doc_id", "peer_id", "marks", F.posexplode("marks").alias("at", "m"))
    near = F.filter(F.expr(f"slice(marks, at + 2, {max(window - 1, 1)})"), lambda x: (x["pos"] <= F.col("m")["pos"] + (window - 1)) & (x["term"] != F.col("m")["term"]))
    return anchors.select("run", "doc_id", "peer_id", "at", F.col("m")["term"].alias("a"), F.explode(F.array_distinct(F.transform(near, lambda x: x["term"]))).alias("b"))


def pack(a: str, b: str):
    """Two term numbers as one long: primitives are cheap to make distinct."""
    return F.shiftleft(F.least(a, b).cast("long"), 32).bitwiseOR(F.greatest(a, b).cast("long"))


def term_numbers(broad: DataFrame) -> DataFrame:
    """(term, number): dense numbers without a sort of all terms in one task."""
    spark = broad.sparkSession
    parts = stage(broad.select("term").distinct().withColumn("part", F.pmod(F.xxhash64("term"), F.lit(64)).cast("int")), "terms")
    from pyspark.sql import Window

    sizes = {r[0]: r[1] for r in parts.groupBy("part").count().collect()}  # 64 rows at most
    before, rows = 0, []
    for k in range(64):
        rows.append((k, before))
        before += sizes.get(k, 0)
    offsets = F.broadcast(spark.createDataFrame(rows, "part int, before int"))
    ranked = parts.withColumn("n", F.row_number().over(Window.partitionBy("part").orderBy("term")))
    return stage(ranked.join(offsets, "part").select("term", (F.col("n") + F.col("before")).cast("int").alias("number")), "numbers")


def doc_numbers(docs: DataFrame) -> DataFrame:
    """(doc_id, number): the ids counted from zero in their order, without a sort in one task."""
    from pyspark.sql import Window

    ids = docs.select(F.col("doc_id").cast("long").alias("doc_id")).where("doc_id is not null").distinct()
    parts = stage(ids.repartitionByRange(64, "doc_id").withColumn("part", F.spark_partition_id()), "ids")
    before, rows = 0, []
    for part, n in sorted(map(tuple, parts.groupBy("part").count().collect())):  # a row for each range
        rows.append((part, before))
        before += n
    offsets = F.broadcast(docs.sparkSession.createDataFrame(rows, "part int, before long"))
    ranked = parts.withColumn("n", F.row_number().over(Window.partitionBy("part").orderBy("doc_id")))
    return stage(ranked.join(offsets, "part").select("doc_id", (F.col("n") + F.col("before") - 1).alias("number")), "numbers")


def asked_pairs(asked: DataFrame, numbers: DataFrame) -> DataFrame:
    """(code): the pairs of numbered terms of one query."""
    terms = asked.select("query_id", F.explode("terms").alias("term")).join(numbers, "term").select("query_id", "number").distinct()
    return terms.toDF("query_id", "x").join(terms.toDF("query_id", "y"), "query_id").where("x < y").select(pack("x", "y").alias("code")).distinct()


def build(docs: DataFrame, runs: DataFrame, p: IndexParams, numbers: DataFrame | None = None, asked: DataFrame | None = None, first: Levels | None = None) -> Levels:
    """All minimal selective and all broad keys of up to s_max terms, with their documents.

    ``docs`` has texts, or terms that are made already.  Peers own ranges of the ids, or of
    ``numbers`` where the ids are not dense.  With ``asked`` (query_id, terms) keys of several terms are
    made of the queries' pairs only: every key that a query can find is there, with all its documents.  ``first`` is the same
    collection's index of single terms, where it is made already.
    """
    spark = docs.sparkSession
    if first is None:
        rows, very = cleaned(docs, runs, p, numbers)
        arr = stage(rows, "cleaned")
    else:
        arr, vocab, very = first.arr, first.vocab, first.very
    numbers = None
    occ = arr.select("run", "doc_id", "peer_id", F.posexplode("terms").alias("pos", "term"))
    terms = arr.select("run", "doc_id", "peer_id", F.explode(F.array_distinct("terms")).alias("key"))  # a document is one row
    if first is None:
        cf = occ.groupBy("run", "term").agg(F.count(F.lit(1)).alias("cf"))
        df = terms.groupBy("run", F.col("key").alias("term")).agg(F.count(F.lit(1)).alias("df"))
        vocab = stage(cf.join(df, ["run", "term"]), "vocab")
    level = classify(vocab.select("run", F.col("term").alias("key"), "df"), runs)
    all_keys = [level.select("run", "key", F.lit(1).alias("size"), "df", "class")]
    parts = [Part(1, terms)]
    limit = p.window if p.s_max is None else p.s_max  # a window holds no larger key; levels end when none is broad
    if limit > 1 and p.window > 1:
        broad = level.where("class = 'broad'").select("run", F.col("key").alias("term"))
        if asked is not None:
            broad = broad.join(asked.select(F.explode("terms").alias("term")).distinct(), "term", "left_semi").select("run", "term")
        numbers = term_numbers(broad)
        restricted = marked(occ, broad, numbers)
        docs2 = expanded(restricted, p.window)
        if asked is not None:
            codes = stage(asked_pairs(asked, numbers), "asked")
            few = codes.count() <= WIDE_AT_MOST
            docs2 = expanded(restricted, p.window, asked=sorted_codes(codes)) if few else docs2.join(codes, "code", "left_semi").select(docs2.columns)
        docs2 = stage(docs2, "pairs")
        freq = stage(classify(docs2.groupBy("run", "code").agg(F.count(F.lit(1)).alias("df")), runs), "pairs")
        low, high = F.shiftright("code", 32), F.col("code").bitwiseAND(F.lit(0xFFFFFFFF))
        named = freq.join(numbers.toDF("x", "first"), low == F.col("first")).join(numbers.toDF("y", "second"), high == F.col("second"))
        named = stage(named.select("run", "code", "df", "class", F.concat_ws(" ", F.least("x", "y"), F.greatest("x", "y")).alias("key")), "pairs")
        all_keys.append(named.select("run", "key", F.lit(2).alias("size"), "df", "class"))
        parts.append(Part(2, docs2, named.select("run", "code", "key"), ("code",), restricted))
        wide = freq.where("class = 'broad'").select("run", "code")
        if limit == 3 and wide.count() <= WIDE_AT_MOST:
            _triples(restricted, wide, numbers, runs, p, all_keys, parts)
        elif limit > 2:
            rows = pair_rows(restricted, p.window).withColumn("code", pack("a", "b"))
            anchored = rows.join(wide, ["run", "code"], "left_semi").select("run", "doc_id", "peer_id", "at", "a", F.array("b").alias("rest"))
            codes = wide.select("run", F.array(low.cast("int"), high.cast("int")).alias("key"))
            _larger(anchored, codes, numbers, runs, p, limit, all_keys, parts)
    keys = all_keys[0]
    for k in all_keys[1:]:
        keys = keys.unionByName(k)
    return Levels(p, runs, arr, vocab, stage(keys, "keys"), parts, numbers, very)


def marked(occ: DataFrame, broad: DataFrame, numbers: DataFrame) -> DataFrame:
    """(run, doc_id, peer_id, marks, pos, num): the occurrences of broad (run, term) of each document, in order."""
    # pairs multiply these rows, so their number of tasks is not left to the size of this small table
    tasks = int(occ.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    marks = occ.join(broad, ["run", "term"], "left_semi").join(numbers, "term").repartition(tasks, "run", "doc_id", "peer_id")
    rows = marks.groupBy("run", "doc_id", "peer_id").agg(F.array_sort(F.collect_list(F.struct("pos", F.col("number").alias("term")))).alias("marks"))
    return stage(rows.withColumn("pos", F.col("marks.pos")).withColumn("num", F.col("marks.term")), "marks")


def sorted_codes(codes: DataFrame):
    """The sorted codes of pairs in every worker, for WIDE_AT_MOST rows at most."""
    return codes.sparkSession.sparkContext.broadcast(np.sort(np.array([r["code"] for r in codes.collect()], np.int64)))


def to_workers(wide: DataFrame):
    """The sorted codes of broad pairs by run, for WIDE_AT_MOST rows at most."""
    codes: dict[int, list[int]] = {}
    for r in wide.collect():
        codes.setdefault(r["run"], []).append(r["code"])
    return wide.sparkSession.sparkContext.broadcast({run: np.sort(np.array(c, np.int64)) for run, c in codes.items()})


def _triples(restricted, wide, numbers, runs, p, all_keys, parts) -> None:
    """The third level where the broad pairs are few enough to be in every worker."""
    docs3 = stage(expanded(restricted, p.window, to_workers(wide)), "triples")
    freq = classify(docs3.groupBy("run", "code", "third").agg(F.count(F.lit(1)).alias("df")), runs)
    x, y, z = (numbers.toDF(t, n) for t, n in (("x", "n1"), ("y", "n2"), ("z", "n3")))
    named = freq.join(x, F.shiftright("code", 32) == F.col("n1")).join(y, F.col("code").bitwiseAND(F.lit(0xFFFFFFFF)) == F.col("n2")).join(z, F.col("third") == F.col("n3"))
    named = stage(named.select("run", "code", "third", "df", "class", F.concat_ws(" ", F.array_sort(F.array("x", "y", "z"))).alias("key")), "triples")
    all_keys.append(named.select("run", "key", F.lit(3).alias("size"), "df", "class"))
    parts.append(Part(3, docs3, named.select("run", "code", "third", "key"), ("code", "third")))


def _larger(anchored, broad, numbers, runs, p, limit, all_keys, parts) -> None:
    """Levels from three on: occurrences that share anchor and all partners but the last are joined,
    and every part of the new key must be broad."""
    for size in range(3, limit + 1):
        x = anchored.withColumn("head", F.expr("slice(rest, 1, size(rest) - 1)")).withColumn("last", F.element_at("rest", -1))
        y = x.select("run", "doc_id", "at", "head", F.col("last").alias("more"))
        new = x.join(y, ["run", "doc_id", "at", "head"]).where("last < more").select("run", "doc_id", "peer_id", "at", "a", F.concat("rest", F.array("more")).alias("rest"))
        new = new.withColumn("key", F.array_sort(F.concat(F.array("a"), "rest")))
        for i in range(size):  # parts without the i-th term
            part = F.concat(F.expr(f"slice(key, 1, {i})"), F.expr(f"slice(key, {i + 2}, {size})"))
            new = new.withColumn("part", part).join(broad.withColumnRenamed("key", "part"), ["run", "part"], "left_semi")
        new = stage(new.select("run", "doc_id", "peer_id", "at", "a", "rest", "key"), "occurrences")
        per_doc = new.select("run", "key", "doc_id", "peer_id").distinct()
        freq = stage(classify(per_doc.groupBy("run", "key").agg(F.count(F.lit(1)).alias("df")), runs), "level")
        if freq.isEmpty():
            return
        words = freq.select("run", "key", "df", "class", F.explode("key").alias("number")).join(numbers, "number")
        named = stage(words.groupBy("run", "key", "df", "class").agg(F.concat_ws(" ", F.array_sort(F.collect_list("term"))).alias("name")), "level")
        all_keys.append(named.select("run", F.col("name").alias("key"), F.lit(size).alias("size"), "df", "class"))
        parts.append(Part(size, per_doc.withColumnRenamed("key", "numbers"), named.select("run", F.col("key").alias("numbers"), F.col("name").alias("key")), ("numbers",)))
        broad = freq.where("class = 'broad'").select("run", "key")
        anchored = new.join(broad, ["run", "key"], "left_semi").select("run", "doc_id", "peer_id", "at", "a", F.expr("array_sort(rest)").alias("rest"))
