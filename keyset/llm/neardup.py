"""Near-duplicate documents by a multi-index Hamming join of MinHash signatures.

A document is its set of word shingles; its signature has SYMBOLS MinHash values of b bits,
in CHUNKS chunks.  By the pigeonhole principle two signatures that differ in at most
CHUNKS * (ERRORS + 1) - 1 symbols agree in some chunk but for ERRORS symbols; every choice of
that many symbols to leave out gives one key, so equality of keys finds all such pairs.
Candidates are confirmed on the full sets.

Copies are one class from the start.  No group of equal keys is multiplied out: its documents
are first compared with the group's most central one; what these links connect becomes one
component; then pairs of a group that are still in different components are compared if they
share enough shingles outside the hub, or if both are so close to the hub that they need none.

Defined cases: null or empty texts and texts without words have an empty set and are linked
with nothing; texts with fewer words than a shingle have one, the whole sequence; equal sets
are linked; of repeated rows each is returned.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from keyset.llm.suffixes import doubled, pairs
from keyset.llm.words import HashOf, id_text, trim
from keyset.shared import release, stage

SYMBOLS, CHUNKS, ERRORS = 50, 10, 1
#: Signatures with fewer equal symbols are no candidates: at similarity 0.8 this many are missed once in 10**8.
FEWEST_EQUAL = 23
#: Written tables have at most a file for so many documents, so that their number grows with the input only.
DOCS_A_FILE = 5_000
#: Steps of the components write files of about this many edges, as many as their number asks for.
EDGES_A_FILE = 500_000
_rng = np.random.Generator(np.random.PCG64(20240101))
_ODD = _rng.integers(0, 1 << 63, SYMBOLS, np.uint64) * np.uint64(2) + np.uint64(1)
_ADD = _rng.integers(0, 1 << 63, SYMBOLS, np.uint64)


def shingles(text: str, n: int, hashes: HashOf) -> np.ndarray:
    """Distinct codes of the word shingles of a text; words are runs of other than ASCII white space, A-Z lower-cased."""
    words = text.encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return np.zeros(0, np.uint64)
    codes = np.fromiter(map(hashes.__getitem__, words), np.uint64, len(words))
    if len(codes) < n:
        return pairs(doubled(codes, 1, len(codes)), np.array([len(codes)], np.uint64))
    return np.unique(doubled(codes, 1, n))


def signature(codes: np.ndarray) -> np.ndarray:
    """SYMBOLS values of 16 bits."""
    best = np.full(SYMBOLS, np.iinfo(np.uint64).max, np.uint64)
    for k in range(0, len(codes), 4096):
        part = codes[k : k + 4096, None] * _ODD[None, :] + _ADD[None, :]
        part ^= part >> np.uint64(31)
        best = np.minimum(best, part.min(axis=0))
    best *= np.uint64(0x9FB21C651E98DF25)
    return (best >> np.uint64(48)).astype(np.uint16)


_SIZE = SYMBOLS // CHUNKS
_LEFT = [np.array([c * _SIZE + i for i in range(_SIZE) if i not in gone]) for c in range(CHUNKS) for gone in combinations(range(_SIZE), ERRORS)]


def keys(signatures: np.ndarray) -> np.ndarray:
    """A row of keys for each signature: its chunks with every choice of left-out symbols."""
    out = np.empty((len(signatures), len(_LEFT)), np.uint64)
    for k, cols in enumerate(_LEFT):
        x = np.full(len(signatures), np.uint64(k * 0x9E3779B9 + 1))
        for c in cols:
            x = pairs(x, signatures[:, c].astype(np.uint64))
        out[:, k] = x
    return out


def signatures(docs: DataFrame, n: int, id_col: str, text_col: str) -> DataFrame:
    """(doc, n_shingles, code, sig, keys) of every document; code identifies the set."""

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        hashes = HashOf()
        for f in frames:
            for k in range(0, len(f), 1000):
                part = f.iloc[k : k + 1000]
                sets = [shingles(t, n, hashes) for t in part[text_col]]
                sigs = np.array([signature(s) for s in sets])
                with np.errstate(over="ignore"):
                    codes = [f"{int((s * np.uint64(0x9E3779B97F4A7C15) ^ s >> np.uint64(7)).sum(dtype=np.uint64)):016x}{int(np.bitwise_xor.reduce(pairs(s, s))):016x}{len(s):x}" if len(s) else None for s in sets]
                yield pd.DataFrame({"doc": part[id_col].to_numpy(), "n_shingles": [len(s) for s in sets], "code": codes, "sig": [s.tobytes() for s in sigs], "keys": [x if len(s) else [] for x, s in zip(keys(sigs).view(np.int64), sets, strict=True)]})
        hashes.clear()
        trim()

    return id_text(docs, id_col, text_col).mapInPandas(run, "doc long, n_shingles long, code string, sig binary, keys array<long>")


def confirmed(candidates: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """(a, b) of the candidate pairs whose sets are similar enough: first the signatures, then the full sets."""
    sig = sets.select("doc", "sig")
    near = candidates.join(sig.toDF("a", "sig_a"), "a").join(sig.toDF("b", "sig_b"), "b")

    def alike(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            if len(f):
                x, y = (np.frombuffer(b"".join(f[c]), np.uint16).reshape(len(f), SYMBOLS) for c in ("sig_a", "sig_b"))
                yield f.loc[(x == y).sum(axis=1) >= FEWEST_EQUAL, ["a", "b"]]

    # the full sets stay in the JVM, a pair at a time: no batch of them is held anywhere
    full = sets.select("doc", "shingles")
    both = near.mapInPandas(alike, "a long, b long").join(full.toDF("a", "set_a"), "a").join(full.toDF("b", "set_b"), "b")
    sizes, common = F.size("set_a") + F.size("set_b"), F.size(F.array_intersect("set_a", "set_b"))
    return both.where(F.lit(100) * common >= F.lit(percent) * (sizes - common)).select("a", "b")


def around_hubs(rest: DataFrame, sets: DataFrame) -> DataFrame:
    """(hub, doc, part, n, n_hub, inside, outside): how many shingles a document shares with its group's hub, and the others."""
    full = sets.select("doc", "shingles")
    spots = rest.where("doc <> hub").select("hub", "doc", "part").distinct()
    both = spots.join(full, "doc").join(full.toDF("hub", "hub_set"), "hub")
    both = both.select("hub", "doc", "part", F.size("shingles").cast("long").alias("n"), F.size("hub_set").cast("long").alias("n_hub"), F.array_except("shingles", "hub_set").alias("outside"))
    return both.select("hub", "doc", "part", "n", "n_hub", (F.col("n") - F.size("outside")).alias("inside"), "outside")


def crossing(rest: DataFrame, sets: DataFrame, percent: int, files: int) -> DataFrame:
    """(a, b) of the pairs of a group that may be similar enough though not by way of its hub.

    Two documents share at most what the one that is less like the hub has in common with it, and
    the shingles outside the hub that both have.  So a pair either meets at a shingle outside the
    hub, or both are so close to the hub that this bound alone does not rule it
    out.  One of the two is not linked with the hub: links with it are pairs of their own here.
    """
    near = stage(around_hubs(rest, sets).coalesce(files), "around")
    unlinked = F.col("inside") * (100 + percent) < (F.col("n") + F.col("n_hub")) * percent
    apart = near.where(unlinked)
    wanted = (F.col("n_a") + F.col("n_b")) * percent
    fits = F.least("n_a", "n_b") * 100 >= F.greatest("n_a", "n_b") * percent
    other = (F.col("part_a") != F.col("part_b")) & fits

    def side(t: DataFrame, x: str, *more: str) -> DataFrame:
        return t.select("hub", *(F.col(c).alias(f"{c}_{x}") for c in ("doc", "part", "n", "inside")), *more)

    # what a document must share outside the hub, whoever the partner: with its shingles ordered by
    # their frequency in the group, the first that both have is among so many of either's rarest
    rows = near.withColumn("most", F.size("outside") + 1 - F.greatest(F.lit(1), F.ceil(F.col("n") * percent / 100) - F.col("inside"))).where("most > 0")
    rows = rows.withColumn("shingle", F.explode("outside")).drop("outside")
    common = rows.groupBy("hub", "shingle").agg(F.count(F.lit(1)).alias("times"))
    order = Window.partitionBy("hub", "doc").orderBy("times", "shingle")
    rare = rows.join(common, ["hub", "shingle"]).withColumn("place", F.row_number().over(order)).where("place <= most and times > 1")
    rare = stage(rare.select("hub", "doc", "part", "n", "n_hub", "inside", "shingle").coalesce(files), "rare")
    met = side(rare.where(unlinked), "a", "shingle").join(side(rare, "b", "shingle"), ["hub", "shingle"]).where(other)
    # a partner has no fewer shingles than percent of one's own
    able = F.col("inside") * (100 + percent) >= (F.col("n") + F.ceil(F.col("n") * percent / 100)) * percent
    close = side(apart.where(able), "a").join(side(near.where(able), "b"), "hub").where(other & (F.least("inside_a", "inside_b") * (100 + percent) >= wanted))
    linked = near.where(~unlinked).select(F.col("hub").alias("doc_a"), F.col("doc").alias("doc_b"))
    found = met.select("doc_a", "doc_b").unionByName(close.select("doc_a", "doc_b")).unionByName(linked)
    return found.select(F.least("doc_a", "doc_b").alias("a"), F.greatest("doc_a", "doc_b").alias("b")).distinct()


def components(edges: DataFrame, files: int) -> DataFrame:
    """(doc, component): smallest document reachable over the edges (a, b), by alternating large and small stars."""
    now = stage(edges.select(F.greatest("a", "b").alias("v"), F.least("a", "b").alias("u")).where("v <> u").distinct().coalesce(files), "edges")
    before = None
    while True:
        state = now.agg(F.count(F.lit(1)), F.sum(F.xxhash64("v", "u").cast("decimal(38,0)"))).first()
        if state == before or not state[0]:
            return now.select(F.col("v").alias("doc"), F.col("u").alias("component"))
        before = state
        files = 1 + state[0] // EDGES_A_FILE
        both = now.unionByName(now.select(F.col("u").alias("v"), F.col("v").alias("u")))
        least = both.groupBy("v").agg(F.least(F.min("u"), F.first("v")).alias("m"))
        large = both.join(least, "v").where("u > v and u <> m").select(F.col("u").alias("v"), F.col("m").alias("u"))
        large = large.distinct()
        least = large.groupBy("v").agg(F.min("u").alias("m"))
        small = large.join(least, "v").where("u <> m").select(F.col("u").alias("v"), F.col("m").alias("u"))
        now = stage(small.unionByName(least.select("v", F.col("m").alias("u"))).where("v <> u").distinct().coalesce(files), "edges")


def near_duplicates(docs: DataFrame, n: int = 5, percent: int = 80, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_shingles, component_id, kept of every document."""
    spark = docs.sparkSession
    made = stage(signatures(docs, n, id_col, text_col), "signatures")
    rows_in = made.count()
    files = 1 + rows_in // DOCS_A_FILE
    firsts = made.where("code is not null").groupBy("code").agg(F.min("doc").alias("rep"), F.count(F.lit(1)).alias("copies"))
    # sets that a thousandth of all rows have are 1,000 at most: these are broadcast, so that no task has to read all copies of one
    hot = F.broadcast(firsts.where(F.col("copies") * 1000 > rows_in).select("code", F.col("rep").alias("hot_rep")))
    marked = made.select("doc", "n_shingles", "code").join(hot, "code", "left")
    rare = marked.where("hot_rep is null").join(firsts, "code", "left").select("doc", "n_shingles", F.coalesce("rep", "doc").alias("rep"))
    classes = rare.unionByName(marked.where("hot_rep is not null").select("doc", "n_shingles", F.col("hot_rep").alias("rep")))
    reps = made.where("code is not null").join(firsts.select(F.col("rep").alias("doc")), "doc", "left_semi").dropDuplicates(["doc"])
    rows = reps.select("doc", "n_shingles", F.explode("keys").alias("key"))
    groups = rows.groupBy("key").agg(F.count(F.lit(1)).alias("size")).where("size > 1")
    shared = stage(rows.join(groups, "key"), "shared")
    release(spark)
    # the document that meets most others is the most central one of its groups, and their hub
    central = shared.groupBy("doc").agg(F.sum("size").alias("met"))
    ranked = shared.join(central, "doc")
    hubs = ranked.groupBy("key").agg(F.max(F.struct("met", (-F.col("doc")).alias("doc"))).alias("best")).select("key", "best", (-F.col("best.doc")).alias("hub"))
    members = stage(ranked.join(hubs, "key").select("key", "doc", "n_shingles", "hub", "best"), "members")
    release(spark)
    involved = members.select("doc").distinct()

    def full(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        hashes = HashOf()
        for f in frames:
            for k in range(0, len(f), 1000):
                part = f.iloc[k : k + 1000]
                sets = [shingles(t, n, hashes) for t in part[text_col]]
                yield pd.DataFrame({"doc": part[id_col].to_numpy(), "sig": [signature(s).tobytes() for s in sets], "shingles": [s.view(np.int64) for s in sets]})
        hashes.clear()
        trim()

    texts = id_text(docs, id_col, text_col).join(involved.withColumnRenamed("doc", id_col), id_col, "left_semi")
    sets = stage(texts.mapInPandas(full, "doc long, sig binary, shingles array<long>").dropDuplicates(["doc"]).coalesce(files), "sets")
    release(spark)
    sizes = members.select("doc", "n_shingles").distinct()
    fits = F.least("n_a", "n_b") * 100 >= F.greatest("n_a", "n_b") * percent
    stars = members.where("doc <> hub").select(F.col("hub").alias("a"), F.col("doc").alias("b"), F.col("n_shingles").alias("n_b")).distinct()
    stars = stage(stars.join(sizes.toDF("a", "n_a"), "a").where(fits).select("a", "b").coalesce(files), "stars")
    known = components(confirmed(stars, sets, percent), files)
    # groups of one family get the family's most central hub, which few of their shingles lie outside of
    lead = members.groupBy("doc").agg(F.max("best").alias("lead"))
    placed = members.join(known, "doc", "left").join(lead, "doc").select("key", "doc", "lead", F.coalesce("component", "doc").alias("part"))
    mixed = placed.groupBy("key").agg(F.min("part").alias("least"), F.max("part").alias("most"), F.max("lead").alias("lead")).where("least < most")
    rest = placed.select("key", "doc", "part").join(mixed.select("key", (-F.col("lead.doc")).alias("hub")), "key")
    fresh = crossing(rest, sets, percent, files).join(stars.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")), ["a", "b"], "left_anti")
    more = confirmed(fresh, sets, percent)
    final = components(known.select(F.col("doc").alias("a"), F.col("component").alias("b")).unionByName(more), files)
    out = classes.join(final.select(F.col("doc").alias("rep"), "component"), "rep", "left").select(F.col("doc").alias(id_col), "n_shingles", F.coalesce("component", "rep").alias("component_id"))
    return out.withColumn("kept", F.col(id_col) == F.col("component_id"))
