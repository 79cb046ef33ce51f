"""Postings with scores, truncation, peers' view, cost measures, retrieval and baselines.

All take :class:`Levels` of one or several runs; every grouping includes the run.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from keyset.functions.text import owner
from keyset.operators.expand import expanded
from keyset.operators.levels import Levels, term_numbers


def lengths(lv: Levels) -> DataFrame:
    """(run, doc_id, dl); a document is one row, so nothing is shuffled."""
    return lv.arr.select("run", "doc_id", F.size("terms").cast("long").alias("dl")).where("dl > 0")


def collection(lv: Levels) -> DataFrame:
    """(run, m, avgdl) over documents that kept a term."""
    return lengths(lv).groupBy("run").agg(F.count(F.lit(1)).alias("m"), F.avg("dl").alias("avgdl"))


def bm25(tf: Column, df: Column, m: Column, dl: Column, avgdl: Column, k1: float = 1.2, b: float = 0.75) -> Column:
    """One term's part of the published BM25 score."""
    idf = F.log(1 + (m - df + 0.5) / (df + 0.5))
    return idf * tf * (k1 + 1) / (tf + k1 * (1 - b + b * dl / avgdl))


def term_scores(lv: Levels, terms: DataFrame | None = None) -> DataFrame:
    """(run, term, doc_id, peer_id, tf, score), of the given (run, term) only where these are given."""
    occ, vocab = lv.occ, lv.vocab.select("run", "term", "df")
    if terms is not None:
        terms = terms.select("run", "term").distinct()
        occ, vocab = occ.join(terms, ["run", "term"], "left_semi"), vocab.join(terms, ["run", "term"], "left_semi")
    tf = occ.groupBy("run", "term", "doc_id", "peer_id").agg(F.count(F.lit(1)).alias("tf"))
    parts = tf.join(lengths(lv), ["run", "doc_id"]).join(F.broadcast(collection(lv)), "run").join(vocab, ["run", "term"])
    return parts.select("run", "term", "doc_id", "peer_id", "tf", bm25(*map(F.col, ("tf", "df", "m", "dl", "avgdl")), lv.params.k1, lv.params.b).alias("score"))


def query_terms(queries: DataFrame, lv: Levels) -> DataFrame:
    """(run, term): the distinct terms of a set of queries, for every run."""
    return queries.select(F.explode("terms").alias("term")).distinct().crossJoin(F.broadcast(lv.runs.select("run")))


def postings(lv: Levels, sizes: tuple[int, ...] = (1, 2, 3), wanted: DataFrame | None = None, scores: DataFrame | None = None) -> DataFrame:
    """(run, size, key, doc_id, peer_id, tf, score) of all keys, or of the wanted (run, key): the sum over the key's terms."""
    rows = lv.documents_of(wanted, sizes).withColumn("term", F.explode(F.split("key", " ")))
    if scores is None:
        scores = term_scores(lv, None if wanted is None else wanted.select("run", F.explode(F.split("key", " ")).alias("term")))
    scored = rows.join(scores.drop("peer_id"), ["run", "term", "doc_id"])
    return scored.groupBy("run", "size", "key", "doc_id", "peer_id").agg(F.sum("tf").alias("tf"), F.round(F.sum("score"), 6).alias("score"))


def order_of(by: str) -> list[Column]:
    return {"bm25": [F.desc("score")], "tf": [F.desc("tf")], "doc_id": []}[by] + [F.col("doc_id")]


def truncate(post: DataFrame, lv: Levels, by: str = "bm25", within: tuple[str, ...] = ()) -> DataFrame:
    """At most df_max postings of a key, the best ones; row_number <= limit is cut before the shuffle."""
    w = Window.partitionBy("run", "key", *within).orderBy(*order_of(by))
    if lv.runs.count() == 1:  # one limit: the plan cuts groups before the exchange
        return post.withColumn("place", F.row_number().over(w)).where(F.col("place") <= lv.runs.first()["df_max"])
    return post.withColumn("place", F.row_number().over(w)).join(F.broadcast(lv.runs.select("run", "df_max")), "run").where("place <= df_max").drop("df_max")


def stored(lv: Levels) -> DataFrame:
    """(run, key, size, class, n): postings kept for each key."""
    return lv.keys.join(F.broadcast(lv.runs.select("run", "df_max", "n_peers")), "run").withColumn("n", F.least("df", "df_max"))


def parts(keys: DataFrame) -> DataFrame:
    """Each key of two or more terms with its parts of one term less."""
    t = keys.where("size > 1").withColumn("t", F.split("key", " ")).withColumn("j", F.explode(F.sequence(F.lit(0), F.col("size") - 1)))
    return t.withColumn("part", F.concat_ws(" ", F.filter("t", lambda x, i: i != F.col("j")))).drop("t")


def stored_by_owner(lv: Levels, n: int) -> DataFrame:
    return stored(lv).groupBy("run", owner(F.col("key"), n).alias("owner_id")).agg(F.sum("n").alias("stored"))


def local(lv) -> DataFrame:
    """(run, peer_id, size, key, local_df): what each peer finds in its own documents.

    Of counted keys (``counts.Counts``) (run, peer_id, size, local_df, keys): how many keys have a frequency.
    """
    if not isinstance(lv, Levels):
        return lv.local.select(F.lit(0).alias("run"), "peer_id", "size", F.col("df").alias("local_df"), F.col("n").alias("keys"))
    return lv.doc_keys.groupBy("run", "peer_id", "size", "key").agg(F.count(F.lit(1)).alias("local_df"))


def inserted(lv) -> DataFrame:
    """Local lists as they travel: cut at df_max; of counted keys, with n for all keys of a row."""
    if not isinstance(lv, Levels):
        return local(lv).withColumn("n", F.col("keys") * F.least("local_df", F.lit(lv.df_max)))
    return local(lv).join(F.broadcast(lv.runs.select("run", "df_max")), "run").withColumn("n", F.least("local_df", "df_max"))


def merged(lv: Levels) -> DataFrame:
    """Global frequencies from the peers' inserts."""
    return local(lv).groupBy("run", "key", "size").agg(F.sum("local_df").alias("df"))


def notifications(lv: Levels) -> DataFrame:
    """(run, peer_id, key): keys that a peer takes for selective though they are broad."""
    wide = lv.keys.where("class = 'broad'").select("run", "key")
    return inserted(lv).where("local_df <= df_max").join(wide, ["run", "key"], "left_semi").select("run", "peer_id", "size", "key", "local_df")


def local_level(lv: Levels) -> DataFrame:
    """(run, key, doc_id, peer_id): pairs that peers find who know their own documents only.

    A peer expands a document by the terms that are broad among its own, so pairs are made with its
    marks alone and not picked from the collaborative index.
    """
    terms = lv.parts[0].docs
    wide = terms.groupBy("run", "peer_id", "key").agg(F.count(F.lit(1)).alias("df")).join(F.broadcast(lv.runs.select("run", "df_max")), "run").where("df > df_max").select("run", "peer_id", F.col("key").alias("term"))
    numbers = term_numbers(wide)
    marks = lv.occ.join(wide, ["run", "peer_id", "term"], "left_semi").join(numbers, "term")
    marked = marks.groupBy("run", "doc_id", "peer_id").agg(F.array_sort(F.collect_list(F.struct("pos", "number"))).alias("m"))
    pairs = expanded(marked.select("run", "doc_id", "peer_id", F.col("m.pos").alias("pos"), F.col("m.number").alias("num")), lv.params.window)
    named = pairs.join(numbers.toDF("x", "n1"), F.shiftright("code", 32) == F.col("n1")).join(numbers.toDF("y", "n2"), F.col("code").bitwiseAND(F.lit(0xFFFFFFFF)) == F.col("n2"))
    return named.select("run", F.concat_ws(" ", F.least("x", "y"), F.greatest("x", "y")).alias("key"), "doc_id", "peer_id")


# Retrieval ---------------------------------------------------------------------------------


def subsets(queries: DataFrame, s_max: int = 3) -> DataFrame:
    """(query_id, key, size): every subset of up to s_max terms of a query."""
    t = queries.select("query_id", F.array_sort(F.array_distinct("terms")).alias("t"))
    one = t.select("query_id", "t", F.posexplode("t").alias("i", "key"))
    out, now = one.select("query_id", "key", F.lit(1).alias("size")), one
    for size in range(2, s_max + 1):
        now = now.select("query_id", "t", F.col("i").alias("before"), F.col("key").alias("head"), F.posexplode("t").alias("i", "last")).where("i > before").select("query_id", "t", "i", F.concat_ws(" ", "head", "last").alias("key"))
        out = out.unionByName(now.select("query_id", "key", F.lit(size).alias("size")))
    return out


def lattice(queries: DataFrame, lv: Levels, s_max: int = 3, prune: bool = True) -> DataFrame:
    """(run, query_id, key, size, df, class): the query's keys in the index.

    Pruned: a larger subset is looked up only if the parts found so far are broad; each level
    is one join with the keys, whose side is never broadcast.
    """
    if not prune:
        return subsets(queries, s_max).join(lv.keys.drop("size"), "key").select("run", "query_id", "key", "size", "df", "class")
    t = queries.select("query_id", F.explode(F.array_distinct("terms")).alias("key"))
    found = t.join(lv.keys.where("size = 1"), "key").select("run", "query_id", "key", "size", "df", "class")
    wide = found.where("class = 'broad'").select("run", "query_id", F.col("key").alias("last"))
    level, out = found, found
    for size in range(2, s_max + 1):
        tried = level.where("class = 'broad'").select("run", "query_id", "key").join(wide, ["run", "query_id"]).where(F.col("last") > F.element_at(F.split("key", " "), -1))
        tried = tried.select("run", "query_id", F.concat_ws(" ", "key", "last").alias("key"))
        level = tried.join(lv.keys.where(F.col("size") == size), ["run", "key"]).select("run", "query_id", "key", "size", "df", "class")
        out = out.unionByName(level)
    return out


def other_thresholds(found: DataFrame, runs: DataFrame) -> DataFrame:
    """(run, base, n_peers, df_max, query_id, key, size, df): the found keys of runs over the same documents.

    ``runs`` (run, base, n_peers, df_max) have the df_max of their base or more: a key is in those that all its parts of one term less
    exceed, with the same documents, and a query finds all these parts in the base.
    """
    own = found.withColumnRenamed("run", "base")
    of = own.select("base", "query_id", F.col("key").alias("part"), F.col("df").alias("of"))
    least = parts(own).join(of, ["base", "query_id", "part"]).groupBy("base", "query_id", "key").agg(F.min("of").alias("least"))
    rows = own.join(least, ["base", "query_id", "key"], "left").join(F.broadcast(runs), "base").where("size = 1 or least > df_max")
    return rows.select("run", "base", "n_peers", "df_max", "query_id", "key", "size", "df")


def overlaps(found: DataFrame, post: DataFrame, queries: DataFrame, scores: DataFrame, runs: DataFrame, k: int = 20) -> DataFrame:
    """(run, overlap) of several runs by ``other_thresholds``: lists of ``post`` are cut at each run's df_max, and a document's score is the same in all runs of a base.

    All that is known of a query's documents meets in one exchange: their scores, and as bits the runs that fetch them.
    """
    few = sorted(r["run"] for r in runs.collect())
    bit = F.element_at(F.create_map(*[F.lit(x) for i, r in enumerate(few) for x in (r, 1 << i)]), F.col("run")).cast("long")
    t = queries.select("query_id", F.explode(F.array_distinct("terms")).alias("term"))
    terms = t.join(scores.select(F.col("run").alias("base"), "term", "doc_id", "score"), "term").select("base", "query_id", "doc_id", "score", F.lit(0).cast("long").alias("fetched"))
    place = F.row_number().over(Window.partitionBy("run", "key").orderBy(*order_of("bm25")))
    lists = post.withColumn("place", place).select(F.col("run").alias("base"), "key", "doc_id", "place")
    limits = found.groupBy("base", "query_id", "key").agg(F.collect_list(F.struct("df_max", bit.alias("bit"))).alias("limits"))
    fetched = F.aggregate("limits", F.lit(0).cast("long"), lambda x, y: x.bitwiseOR(F.when(F.col("place") <= y["df_max"], y["bit"]).otherwise(0)))
    docs = limits.join(lists, ["base", "key"]).select("base", "query_id", "doc_id", F.lit(None).cast("double").alias("score"), fetched.alias("fetched")).where("fetched <> 0")
    every = terms.unionByName(docs).repartition("base", "query_id").groupBy("base", "query_id", "doc_id").agg(F.round(F.sum("score"), 6).alias("score"), F.bit_or("fetched").alias("fetched"))
    best = [F.desc("score"), F.col("doc_id")]
    every = every.withColumn("rank", F.row_number().over(Window.partitionBy("base", "query_id").orderBy(*best)))
    theirs = every.where(F.col("rank") <= k).groupBy("base", "query_id").agg(F.count(F.lit(1)).alias("n")).join(F.broadcast(runs.select("run", "base")), "base")
    ours = every.where("fetched <> 0").join(F.broadcast(runs.select("run", "base")), "base").where(F.col("fetched").bitwiseAND(bit) != 0)
    ours = ours.withColumn("place", F.row_number().over(Window.partitionBy("base", "query_id", "run").orderBy(*best))).where((F.col("place") <= k) & (F.col("rank") <= k))
    hits = ours.groupBy("run", "query_id").agg(F.count(F.lit(1)).alias("hit"))
    return theirs.join(hits, ["run", "query_id"], "left").groupBy("run").agg(F.avg(F.coalesce("hit", F.lit(0)) / F.least("n", F.lit(k))).alias("overlap"))


def refine(wanted: DataFrame, lv: Levels) -> DataFrame:
    """(run, query_id, key, term, doc_id or null): of the stored lists of keys of one or two terms, the
    documents in which one more term shares a window with the whole key.

    ``wanted`` has (run, query_id, key, term).  Only listed documents are looked at.
    """
    lists = lv.documents_of(wanted.select("run", "key").distinct()).select("run", "key", "doc_id")
    rows = wanted.select("run", "key", "term").distinct().join(lists, ["run", "key"])
    terms = wanted.select("run", F.explode(F.array_union(F.split("key", " "), F.array("term"))).alias("term")).distinct()
    places = lv.occ.join(terms, ["run", "term"], "left_semi").groupBy("run", "doc_id", "term").agg(F.collect_list("pos").alias("at"))
    own = F.split("key", " ")
    for name, term in (("x", own[0]), ("y", F.element_at(own, -1)), ("z", F.col("term"))):
        at = places.select("run", "doc_id", F.col("term").alias("t"), F.col("at").alias(name))
        rows = rows.withColumn("t", term).join(at, ["run", "doc_id", "t"]).drop("t")
    near = F.exists("x", lambda a: F.exists("y", lambda b: F.exists("z", lambda c: F.greatest(a, b, c) - F.least(a, b, c) < lv.params.window)))
    hits = rows.where(near).select("run", "key", "term", "doc_id").distinct()
    return wanted.join(hits, ["run", "key", "term"], "left")


def frontier(found: DataFrame) -> DataFrame:
    """Only keys that no other found key of the query contains."""
    larger = found.select("run", "query_id", F.split("key", " ").alias("more"))
    own = found.withColumn("own", F.split("key", " "))
    inside = (own["run"] == larger["run"]) & (own["query_id"] == larger["query_id"]) & (F.size("own") < F.size("more")) & (F.size(F.array_except("own", "more")) == 0)
    return own.join(larger, inside, "left_anti").drop("own")


def fetch(found: DataFrame, kept: DataFrame) -> DataFrame:
    """Postings of the found keys."""
    return found.select("run", "query_id", "key").join(kept.select("run", "key", "doc_id"), ["run", "key"])


def ranked(candidates: DataFrame, queries: DataFrame, lv: Levels, k: int = 20, scores: DataFrame | None = None) -> DataFrame:
    """The union's k best documents by BM25 over all query terms, each counted once."""
    docs = candidates.select("run", "query_id", "doc_id").distinct()
    t = queries.select("query_id", F.explode(F.array_distinct("terms")).alias("term"))
    sums = docs.join(t, "query_id").join((term_scores(lv, query_terms(queries, lv)) if scores is None else scores).select("run", "term", "doc_id", "score"), ["run", "term", "doc_id"]).groupBy("run", "query_id", "doc_id").agg(F.round(F.sum("score"), 6).alias("score"))
    return top(sums, k)


def top(sums: DataFrame, k: int) -> DataFrame:
    w = Window.partitionBy("run", "query_id").orderBy(F.desc("score"), "doc_id")
    return sums.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)


def central(queries: DataFrame, lv: Levels, k: int = 20, scores: DataFrame | None = None) -> DataFrame:
    """Central term engine: BM25 over all documents with any query term."""
    t = queries.select("query_id", F.explode(F.array_distinct("terms")).alias("term"))
    sums = t.join(term_scores(lv, query_terms(queries, lv)) if scores is None else scores, "term").groupBy("run", "query_id", "doc_id").agg(F.round(F.sum("score"), 6).alias("score"))
    return top(sums, k)


def overlap(ours: DataFrame, theirs: DataFrame, k: int = 20) -> DataFrame:
    """(run, overlap): mean share of the baseline's results that are found."""
    base = theirs.groupBy("run", "query_id").agg(F.count(F.lit(1)).alias("n"))
    both = theirs.join(ours.select("run", "query_id", "doc_id"), ["run", "query_id", "doc_id"]).groupBy("run", "query_id").agg(F.count(F.lit(1)).alias("hit"))
    return base.join(both, ["run", "query_id"], "left").groupBy("run").agg(F.avg(F.coalesce("hit", F.lit(0)) / F.least("n", F.lit(k))).alias("overlap"))
