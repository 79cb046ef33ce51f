"""Frequencies of all keys of up to three terms, without their names and documents.

Measures of a whole index need how many keys have which frequency, in all and by peer, and no key's
name.  Documents become numbers of terms, a batch with its own dictionary at a time; the distinct
(document, key) rows of a batch leave it as sorted differences of key numbers, about two bytes a row,
dealt by the key's first term.  As a term has at most f_very occurrences, no part of them is large.
Every key is counted.
"""

from __future__ import annotations

import struct
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keyset.config import IndexParams
from keyset.functions.md5 import AT_ONCE, heads
from keyset.functions.text import owner
from keyset.operators import index
from keyset.operators.expand import MARKS_AT_ONCE, among
from keyset.operators.levels import Levels
from keyset.shared import release, spread, stage

#: Occurrences that share a dictionary; a longer document stands alone.
TOKENS_AT_ONCE = 500_000
#: Distinct (document, key) rows that leave a worker together, and those that a part counts, about.
ROWS_AT_ONCE, ROWS_OF_PART = 4_000_000, 2_000_000
#: Terms and pairs that are broad up to these numbers are sent to all workers; with more of them the index itself is built and counted.
TERMS_AT_MOST, PAIRS_AT_MOST = 1_500_000, 16_000_000

KEYS, LOCAL, WIDE, OWN, BELOW, OWNER = range(6)
ROWS = "what int, peer_id int, bucket int, df long, n long, codes binary, dfs binary"


class TooMany(Exception):
    """More broad terms or pairs than are sent to the workers."""


@dataclass
class Counts:
    """keys(size, bucket, df, n): how many keys have a frequency; local(size, peer_id, bucket, df, n): the same among each peer's
    documents.  A key is in the index of the i-th df_max given where its bucket, the number of them that all its parts exceed, is over i;
    single terms are in all of them."""

    keys: DataFrame
    local: DataFrame
    docs: int
    occurrences: int
    #: Distinct pairs and rows of pairs that peers find who know their own documents only.
    own_pairs: int
    own_rows: int
    #: Parts of keys that were looked up, and those of them that are not broad or have fewer documents than the key.
    checked: int
    violations: int
    #: The least df_max; all keys counted are in its index.
    df_max: int
    #: (owner_id, n): the postings of lists cut at the least df_max, by the peer that a hash of the key's name gives, where owners were asked for.
    owners: DataFrame | None = None


def squeeze(x: np.ndarray) -> bytes:
    """Whole numbers from zero on, a byte's place at a time, compressed."""
    wide = max(1, (int(x.max()).bit_length() + 7) // 8) if len(x) else 1
    planes = np.ascontiguousarray(x.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :wide].T)
    return struct.pack("<BQ", wide, len(x)) + pa.compress(planes.tobytes(), codec="zstd", asbytes=True)


def unsqueeze(b: bytes) -> np.ndarray:
    wide, n = struct.unpack_from("<BQ", b)
    planes = np.frombuffer(pa.decompress(b[9:], wide * n, codec="zstd", asbytes=True), np.uint8).reshape(wide, n)
    out = np.zeros((n, 8), np.uint8)
    out[:, :wide] = planes.T
    return out.view("<i8").ravel()


def squeeze_sorted(x: np.ndarray) -> bytes:
    return squeeze(np.diff(x, prepend=0))


def unsqueeze_sorted(b: bytes) -> np.ndarray:
    return np.cumsum(unsqueeze(b))


def runs(x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The distinct values of a sorted array, and how often each is there."""
    at = np.flatnonzero(np.concatenate([np.ones(min(1, len(x)), bool), x[1:] != x[:-1]]))
    return x[at], np.diff(np.append(at, len(x)))


def encoded(docs: DataFrame, p: IndexParams) -> DataFrame:
    """Batches of (doc_id, terms) as numbers: peers and sizes of the documents, the terms' places in the batch's words, and each word's counts by peer."""
    per, last = p.docs_per_peer, p.n_peers - 1
    schema = "peers binary, sizes binary, ids binary, words array<string>, at array<int>, peer array<int>, cf array<long>, df array<long>"

    def row(docs: list, sizes: list, flats: list) -> pa.RecordBatch:
        peers = np.minimum(np.concatenate(docs) // per, last).astype(np.int64)
        sizes, flat = np.concatenate(sizes), pa.concat_arrays(flats).dictionary_encode()
        ids, n = flat.indices.to_numpy().astype(np.int64), max(1, len(flat.dictionary))
        order = np.argsort(-np.bincount(ids, minlength=n), kind="stable")  # frequent words have small numbers
        rank = np.empty(n, np.int64)
        rank[order] = np.arange(n)
        ids, words = rank[ids], flat.dictionary.take(pa.array(order[: len(flat.dictionary)]))
        some, own = np.unique(peers, return_inverse=True)
        of = np.repeat(np.arange(len(sizes)), sizes)
        cf = np.bincount(own[of] * n + ids, minlength=len(some) * n)
        rows, _ = runs(np.sort(of * n + ids))
        df = np.bincount(own[rows // n] * n + rows % n, minlength=len(some) * n)
        at = np.flatnonzero(cf)
        lists = [words, pa.array(at % n, pa.int32()), pa.array(some[at // n], pa.int32()), pa.array(cf[at], pa.int64()), pa.array(df[at], pa.int64())]
        lists = [pa.ListArray.from_arrays(pa.array([0, len(x)], pa.int32()), x) for x in lists]
        low = int(peers.min())  # negative ids
        blobs = [pa.array([b], pa.binary()) for b in (struct.pack("<q", low) + squeeze(peers - low), squeeze(sizes), squeeze(ids))]
        return pa.RecordBatch.from_arrays(blobs + lists, names=[x.split()[0] for x in schema.split(", ")])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, n = ([], [], []), 0
        for b in batches:
            flat, sizes = b.column("terms").flatten(), np.diff(b.column("terms").offsets.to_numpy()).astype(np.int64)
            ids, ends, first = b.column("doc_id").to_numpy(), np.cumsum(sizes), 0
            while first < len(sizes):
                before = ends[first] - sizes[first]
                last = max(first + 1, int(np.searchsorted(ends, before + TOKENS_AT_ONCE - n, "right")))
                for x, y in zip(held, (ids[first:last], sizes[first:last], flat.slice(before, ends[last - 1] - before)), strict=True):
                    x.append(y)
                n, first = n + int(ends[last - 1] - before), last
                if n >= TOKENS_AT_ONCE or first < len(sizes):
                    yield row(*held)
                    held, n = ([], [], []), 0
        if held[0]:
            yield row(*held)

    return docs.select("doc_id", "terms").mapInArrow(run, schema)


def by_peer(batches: DataFrame) -> DataFrame:
    """(term, peer_id, cf, df)."""

    def run(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in rows:
            for i in range(len(b)):
                words, at, peer, cf, df = (b.column(c).slice(i, 1).flatten() for c in ("words", "at", "peer", "cf", "df"))
                yield pa.RecordBatch.from_arrays([words.take(at), peer, cf, df], names=["term", "peer_id", "cf", "df"])

    counts = batches.select("words", "at", "peer", "cf", "df").mapInArrow(run, "term string, peer_id int, cf long, df long")
    return counts.groupBy("term", "peer_id").agg(F.sum("cf").alias("cf"), F.sum("df").alias("df"))


class Batch:
    """The broad occurrences of a batch's documents: document, place (apart by a window between documents), number."""

    def __init__(self, row: pa.RecordBatch, broad: pa.Array, very: pa.Array, window: int):
        peers, sizes, ids = (row.column(c)[0].as_py() for c in ("peers", "sizes", "ids"))
        self.peers = unsqueeze(peers[8:]) + struct.unpack_from("<q", peers)[0]
        sizes, ids, words = unsqueeze(sizes), unsqueeze(ids), row.column("words").flatten()
        number = pc.fill_null(pc.index_in(words, value_set=broad), -1).to_numpy().astype(np.int64)
        stays = ~pc.is_in(words, value_set=very).to_numpy(zero_copy_only=False)
        doc, kept = np.repeat(np.arange(len(sizes)), sizes), stays[ids]
        place = np.cumsum(kept) + doc * window
        self.docs = int(np.count_nonzero(np.bincount(doc[kept], minlength=len(sizes))))
        num = number[ids]
        marks = num >= 0
        self.doc, self.place, self.num = doc[marks], place[marks], num[marks]

    def chunks(self) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        first = 0
        while first < len(self.doc):
            last = first + MARKS_AT_ONCE
            if last < len(self.doc):  # a document stays whole
                last = int(np.searchsorted(self.doc, self.doc[last]))
                if last <= first:
                    last = int(np.searchsorted(self.doc, self.doc[first], "right"))
            part = slice(first, last)
            yield self.doc[part], self.place[part], self.num[part]
            first = last


def near(place: np.ndarray, num: np.ndarray, d: int, window: int) -> np.ndarray:
    """Whether a mark and the d-th after it are two terms of one window."""
    return (place[d:] - place[:-d] < window) & (num[d:] != num[:-d])


def pairs_of(doc: np.ndarray, place: np.ndarray, num: np.ndarray, window: int, terms: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct (document, code)."""
    low, found = int(doc[0]), []
    for d in range(1, min(window, len(doc))):
        at = np.flatnonzero(near(place, num, d, window))
        x, y = num[at], num[at + d]
        found.append(((doc[at] - low) * terms + np.minimum(x, y)) * terms + np.maximum(x, y))
    if not found:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    rows = np.concatenate(found)
    rows.sort()
    rows, _ = runs(rows)
    own = rows // (terms * terms)
    return own + low, rows - own * (terms * terms)


def occurrences_of(doc: np.ndarray, place: np.ndarray, num: np.ndarray, window: int, terms: int) -> tuple[np.ndarray, np.ndarray]:
    """The codes of distinct (document, code), and those of the further occurrences of the same."""
    low, found = int(doc[0]), [np.zeros(0, np.int64)]
    for d in range(1, min(window, len(doc))):
        at = np.flatnonzero(near(place, num, d, window))
        x, y = num[at], num[at + d]
        found.append(((doc[at] - low) * terms + np.minimum(x, y)) * terms + np.maximum(x, y))
    rows = np.concatenate(found)
    rows.sort()
    rows, n = runs(rows)
    code = rows % (terms * terms)
    return code, np.repeat(code, n - 1)


class Chosen:
    """Sorted codes, with a table of bits that most others do not pass."""

    def __init__(self, codes: np.ndarray):
        self.codes, self.shift = codes, np.uint64(64 - max(16, min(28, (8 * len(codes)).bit_length())))
        self.bits = np.zeros(1 << (61 - int(self.shift)), np.uint8)
        h = self.hash(codes)
        np.bitwise_or.at(self.bits, h >> np.uint64(3), np.left_shift(np.uint8(1), (h & np.uint64(7)).astype(np.uint8)))

    def hash(self, codes: np.ndarray) -> np.ndarray:
        return (codes.view(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> self.shift

    def among(self, codes: np.ndarray) -> np.ndarray:
        h = self.hash(codes)
        yes = (self.bits[h >> np.uint64(3)] >> (h & np.uint64(7)).astype(np.uint8)) & 1 == 1
        at = np.flatnonzero(yes)
        yes[at] = among(codes[at], self.codes)
        return yes


def triples_of(doc: np.ndarray, place: np.ndarray, num: np.ndarray, window: int, terms: int, wide: Chosen) -> tuple[np.ndarray, np.ndarray]:
    """Distinct (document, code) of terms that share a window and whose pairs are all broad."""
    some, rank = np.unique(num, return_inverse=True)  # numbers inside the chunk keep rows in one long
    broad, low, few, found = {}, int(doc[0]), len(some), []
    if (int(doc[-1]) - low + 1) * few**3 >= 1 << 62 and doc[-1] > low:
        half = int(np.searchsorted(doc, doc[len(doc) // 2])) or int(np.searchsorted(doc, low, "right"))
        both = [triples_of(doc[x], place[x], num[x], window, terms, wide) for x in (slice(0, half), slice(half, None))]
        return tuple(np.concatenate(x) for x in zip(*both, strict=True))
    for d in range(1, min(window, len(doc))):
        yes = near(place, num, d, window)
        at = np.flatnonzero(yes)
        x, y = num[at], num[at + d]
        yes[at] = wide.among(np.minimum(x, y) * terms + np.maximum(x, y))
        broad[d] = yes
    for e in broad:
        last = broad[e]
        n = len(last)
        for d in range(1, e):
            at = np.flatnonzero(broad[d][:n] & last & broad[e - d][d : d + n])
            if len(at):
                x, y, z = rank[at], rank[at + d], rank[at + e]
                least, most = np.minimum(np.minimum(x, y), z), np.maximum(np.maximum(x, y), z)
                found.append((((doc[at] - low) * few + least) * few + (x + y + z - least - most)) * few + most)
    if not found:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    rows = np.concatenate(found)
    rows.sort()
    rows, _ = runs(rows)
    rows, c = np.divmod(rows, few)
    rows, b = np.divmod(rows, few)
    own, a = np.divmod(rows, few)
    return own + low, (some[a] * terms + some[b]) * terms + some[c]


def dealt(code: np.ndarray, peers: np.ndarray, size: int, terms: int, parts: int) -> Iterator[tuple[int, int, bytes]]:
    """(part, peer, blob) of the rows of a batch; inside a part the first term counts in steps of ``parts``."""
    rest = terms ** (size - 1)
    for peer in np.unique(peers):
        own = code if len(peers) == 0 or (peers == peer).all() else code[peers == peer]
        first, tail = np.divmod(own, rest)
        step, part = np.divmod(first, parts)
        span = (-(-terms // parts)) * rest
        rows = part * span + step * rest + tail
        rows.sort()
        ends = np.searchsorted(rows, np.arange(parts + 1) * span)
        for k in np.flatnonzero(np.diff(ends)):
            yield int(k), int(peer), squeeze_sorted(rows[ends[k] : ends[k + 1]] - k * span)


def blobs(batches: DataFrame, p: IndexParams, sent, size: int, terms: int, parts: int) -> DataFrame:
    """(part, peer_id, rows) of keys of two or three terms; parts of negative numbers have the number of documents that kept a term."""

    def run(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        broad, very = sent.value["broad"], sent.value["very"]
        wide = None if size == 2 else Chosen(unsqueeze_sorted(sent.value["pairs"]))
        types, names = (pa.int32(), pa.int32(), pa.binary()), ["part", "peer_id", "rows"]
        held, n, docs = [], 0, 0

        def sent_on() -> pa.RecordBatch:
            code, peers = (np.concatenate(x) for x in zip(*held, strict=True))
            held.clear()
            return pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*dealt(code, peers, size, terms, parts), strict=True), types, strict=True)], names=names)

        for b in rows:
            for row in (b.slice(i, 1) for i in range(len(b))):
                m = Batch(row, broad, very, p.window)
                docs += m.docs
                for c in m.chunks():
                    doc, code = pairs_of(*c, p.window, terms) if wide is None else triples_of(*c, p.window, terms, wide)
                    if len(code):
                        held.append((code, m.peers[doc].astype(np.int32)))
                        n += len(code)
                    if n >= ROWS_AT_ONCE:
                        yield sent_on()
                        n = 0
                        pa.default_memory_pool().release_unused()
        if held:
            yield sent_on()
        if wide is None:
            yield pa.RecordBatch.from_arrays([pa.array([x], t) for x, t in zip((-1 - docs, 0, b""), types, strict=True)], names=names)

    return batches.select("peers", "sizes", "ids", "words").mapInArrow(run, "part int, peer_id int, rows binary")


def names_of(code: np.ndarray, size: int, terms: int, names: pa.Array) -> pa.Array:
    """The names of keys: terms are numbered in their order, so a code has them in order."""
    out = []
    for _ in range(size):
        code, last = np.divmod(code, terms)
        out.insert(0, names.take(pa.array(last)))
    return pc.binary_join_element_wise(*out, " ")


def by_owner(code: np.ndarray, n: np.ndarray, size: int, terms: int, names: pa.Array, owners: int) -> np.ndarray:
    """The sums of ``n`` by owner of the key."""
    out = np.zeros(owners, np.int64)
    for i in range(0, len(code), AT_ONCE):
        part = slice(i, i + AT_ONCE)
        out += np.bincount(heads(names_of(code[part], size, terms, names)) % owners, n[part], owners).astype(np.int64)
    return out


def tally(size: int, terms: int, parts: int, df_max: tuple[int, ...], sent, more: bool, owners: int = 0) -> Callable[[pa.Table], pa.Table]:
    """Counts the keys of a part."""
    rest, limits = terms ** (size - 1), np.sort(np.array(df_max))

    def parts_of(code: np.ndarray) -> list[np.ndarray]:
        """The documents of each key's parts of one term less; -1 where a part is no broad key."""
        if size == 2:
            dfs = sent.value["dfs"]
            return [dfs[code // terms], dfs[code % terms]]
        pairs, dfs = unsqueeze_sorted(sent.value["pairs"]), unsqueeze(sent.value["pair_dfs"])
        ab, c = np.divmod(code, terms)
        a, b = np.divmod(ab, terms)
        at = [(np.minimum(np.searchsorted(pairs, x), max(0, len(pairs) - 1)), x) for x in (ab, a * terms + c, b * terms + c)]
        return [np.where(pairs[i] == x, dfs[i], -1) for i, x in at]

    def histogram(bucket: np.ndarray, df: np.ndarray) -> Iterator[tuple[int, int, int]]:
        high = int(df.max()) + 1 if len(df) else 1
        n = np.bincount(bucket * high + df)
        for k in np.flatnonzero(n):
            yield int(k) // high, int(k) % high, int(n[k])

    def run(table: pa.Table) -> pa.Table:
        part, out = table.column("part")[0].as_py(), []
        peers: dict[int, list[np.ndarray]] = {}
        for peer, b in zip(table.column("peer_id").to_pylist(), table.column("rows").to_pylist(), strict=True):
            peers.setdefault(peer, []).append(unsqueeze_sorted(b))
        rows = {peer: np.sort(np.concatenate(x)) for peer, x in peers.items()}
        whole = next(iter(rows.values())) if len(rows) == 1 else np.sort(np.concatenate(list(rows.values())))

        def code_of(x: np.ndarray) -> np.ndarray:
            step, tail = np.divmod(x, rest)
            return (step * parts + part) * rest + tail

        many = more or len(limits) > 1
        keys, df = runs(whole)
        own_parts = parts_of(code_of(keys)) if many else []
        bucket = np.searchsorted(limits, np.minimum.reduce(own_parts), "left") if many else np.ones(len(keys), np.int64)
        out += [(KEYS, 0, b, d, n, None, None) for b, d, n in histogram(bucket, df)]
        if many:
            out.append((BELOW, 0, 0, 0, sum(int(np.count_nonzero(x >= 0)) for x in own_parts), None, None))
            out.append((BELOW, 1, 0, 0, sum(int(np.count_nonzero((x >= 0) & ((x <= limits[0]) | (x < df)))) for x in own_parts), None, None))
        if owners:
            n = by_owner(code_of(keys), np.minimum(df, limits[0]), size, terms, sent.value["broad"], owners)
            out += [(OWNER, int(k), 0, 0, int(n[k]), None, None) for k in np.flatnonzero(n)]
        own = []
        for peer, x in rows.items():
            k, n = (keys, df) if x is whole else runs(x)
            of = bucket if x is whole else bucket[np.searchsorted(keys, k)]
            out += [(LOCAL, peer, b, d, m, None, None) for b, d, m in histogram(of, n)]
            if more and size == 2:
                code, broad = code_of(k), sent.value["own"].get(peer, np.zeros(0, np.int64))
                yes = among(code // terms, broad) & among(code % terms, broad)
                own.append(k[yes])
                out.append((OWN, 1, 0, 0, int(n[yes].sum()), None, None))
        if own:
            out.append((OWN, 0, 0, 0, len(np.unique(np.concatenate(own))), None, None))
        if size == 2:
            yes = df > limits[0]
            out.append((WIDE, 0, 0, 0, int(np.count_nonzero(yes)), squeeze_sorted(code_of(keys[yes])), squeeze(df[yes])))
        types = (pa.int32(), pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.binary(), pa.binary())
        return pa.table([pa.array(x, t) for x, t in zip(zip(*out, strict=True), types, strict=True)], names=[x.split()[0] for x in ROWS.split(", ")])

    return run


def chosen(vocab: DataFrame, p: IndexParams, least: int) -> tuple[pa.Table, pa.Array]:
    """The broad terms (term, df) in their order, and the terms dropped for being very frequent."""
    wide = vocab.where((F.col("cf") <= p.f_very) & (F.col("df") > least))
    if wide.count() > TERMS_AT_MOST:
        raise TooMany
    very = vocab.where(F.col("cf") > p.f_very).select("term").toArrow().column("term").combine_chunks()
    return wide.select("term", "df").orderBy("term").toArrow(), very


def count(docs: DataFrame, p: IndexParams, df_max: tuple[int, ...], more: bool = False, owners: int = 0) -> Counts:
    """Counts of the index over all of ``docs`` (doc_id, terms), for one or several df_max; peers own ranges of the ids.

    With ``more`` also what peers find alone, and the comparison of keys with their parts; with ``owners`` also what each of so many
    owners of keys stores.
    """
    spark, least = docs.sparkSession, min(df_max)
    batches = stage(encoded(spread(docs), p), "encoded")
    local = stage(by_peer(batches), "terms")
    total = local.groupBy("term").agg(F.sum("cf").alias("cf"), F.sum("df").alias("df"))
    vocab = stage(total, "vocab")
    occurrences = vocab.agg(F.sum("cf").alias("n")).first()["n"] or 0
    kept = vocab.where(F.col("cf") <= p.f_very)
    broad, very = chosen(vocab, p, least)
    names = broad.column("term").combine_chunks()
    kept_occurrences = kept.agg(F.sum("cf").alias("n")).first()["n"] or 0
    terms, parts = max(1, len(names)), max(12, occurrences * 5 // ROWS_OF_PART)
    sent = {"broad": names, "very": very, "dfs": broad.column("df").to_numpy()}
    if more:
        mine = local.where(F.col("df") > least).join(F.broadcast(vocab.where(F.col("cf") > p.f_very).select("term")), "term", "left_anti").toArrow()
        number = pc.index_in(mine.column("term").combine_chunks(), value_set=names).to_numpy(zero_copy_only=False)
        peer = mine.column("peer_id").to_numpy()
        sent["own"] = {int(x): np.sort(number[peer == x].astype(np.int64)) for x in np.unique(peer)}
    by_size = [local.join(kept.select("term"), "term").select(F.lit(1).alias("size"), F.lit(LOCAL).alias("what"), "peer_id", "df").unionByName(kept.select(F.lit(1).alias("size"), F.lit(KEYS).alias("what"), F.lit(0).alias("peer_id"), "df"))
               .groupBy("size", "what", "peer_id", "df").agg(F.count(F.lit(1)).alias("n")).withColumn("bucket", F.lit(len(df_max)))]
    docs_kept, own, below = 0, [0, 0], [0, 0]
    for size in (2, 3):
        to_all = spark.sparkContext.broadcast(sent)
        made = blobs(batches, p, to_all, size, terms, parts)
        if size == 2:  # the documents are counted where they are read
            made = made.withColumn("docs", F.when(F.col("part") < 0, -1 - F.col("part")).otherwise(0)).withColumn("part", F.greatest("part", F.lit(-1)))
        else:
            made = made.withColumn("docs", F.lit(0))
        rows = stage(made.groupBy("part").applyInArrow(_counted(tally(size, terms, parts, df_max, to_all, more, owners)), ROWS), "counted")
        del made
        for what, which, n in rows.where(F.col("what").isin(OWN, BELOW) | F.col("peer_id").isin(-1)).groupBy("what", "peer_id").agg(F.sum("n")).collect():
            if which == -1:
                docs_kept += n
            elif what == OWN:
                own[which] += n
            else:
                below[which] += n
        if owners:
            stored = rows.where(F.col("what") == OWNER).select(F.col("peer_id").alias("owner_id"), "n").unionByName(kept.select(owner(F.col("term"), owners).alias("owner_id"), F.least("df", F.lit(least)).alias("n")) if size == 2 else stored)
        by_size.append(rows.where(F.col("what").isin(KEYS, LOCAL) & (F.col("peer_id") != -1)).groupBy("what", "peer_id", "bucket", "df").agg(F.sum("n").alias("n")).withColumn("size", F.lit(size)))
        if size == 2:
            wide = rows.where(F.col("what") == WIDE)
            if (wide.agg(F.sum("n").alias("n")).first()["n"] or 0) > PAIRS_AT_MOST:
                raise TooMany
            found = wide.select("codes", "dfs").collect()
            codes = np.concatenate([np.zeros(0, np.int64), *[unsqueeze_sorted(bytes(r["codes"])) for r in found]])
            order = np.argsort(codes)
            sent = {"broad": names, "very": very, "pairs": squeeze_sorted(codes[order])}
            if more or len(df_max) > 1:
                sent["pair_dfs"] = squeeze(np.concatenate([np.zeros(0, np.int64), *[unsqueeze(bytes(r["dfs"])) for r in found]])[order])
            del found, codes, order
            release(spark)
    rows = by_size[0].unionByName(by_size[1]).unionByName(by_size[2])
    rows = stage(rows.select(*[F.col(c).cast(t).alias(c) for c, t in (("size", "int"), ("what", "int"), ("peer_id", "int"), ("bucket", "int"), ("df", "long"), ("n", "long"))]).coalesce(1), "counts")
    keys = rows.where(F.col("what") == KEYS).select("size", "bucket", "df", "n")
    return Counts(keys, rows.where(F.col("what") == LOCAL).select("size", "peer_id", "bucket", "df", "n"), docs_kept, kept_occurrences, *own, *below, least, stored.groupBy("owner_id").agg(F.sum("n").alias("n")) if owners else None)


def pair_occurrences(docs: DataFrame, p: IndexParams) -> DataFrame:
    """(key, df, cf): in how many documents of (doc_id, terms) two broad terms share a window, and how often."""
    batches = stage(encoded(spread(docs), p), "encoded")
    vocab = stage(by_peer(batches).groupBy("term").agg(F.sum("cf").alias("cf"), F.sum("df").alias("df")), "vocab")
    broad, very = chosen(vocab, p, p.df_max)
    names = broad.column("term").combine_chunks()
    terms, parts = max(1, len(names)), max(12, (vocab.agg(F.sum("cf").alias("n")).first()["n"] or 0) * 5 // ROWS_OF_PART)
    sent, all_of = docs.sparkSession.sparkContext.broadcast({"broad": names, "very": very}), np.zeros(1, np.int64)

    def made(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, n = [], 0

        def sent_on() -> pa.RecordBatch:
            out = [(part, more, b) for more, codes in enumerate(zip(*held, strict=True)) for part, _, b in dealt(np.concatenate(codes), all_of, 2, terms, parts)]
            held.clear()
            return pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*out, strict=True), (pa.int32(), pa.int32(), pa.binary()), strict=True)], names=["part", "more", "rows"])

        for b in rows:
            for row in (b.slice(i, 1) for i in range(len(b))):
                for c in Batch(row, sent.value["broad"], sent.value["very"], p.window).chunks():
                    codes = occurrences_of(*c, p.window, terms)
                    if len(codes[0]):
                        held.append(codes)
                        n += len(codes[0]) + len(codes[1])
                    if n >= ROWS_AT_ONCE:
                        yield sent_on()
                        n = 0
                        pa.default_memory_pool().release_unused()
        if held:
            yield sent_on()

    def tallied(table: pa.Table) -> pa.Table:
        part, rows = table.column("part")[0].as_py(), ([], [np.zeros(0, np.int64)])
        for more, b in zip(table.column("more").to_pylist(), table.column("rows").to_pylist(), strict=True):
            rows[more].append(unsqueeze_sorted(b))
        keys, df = runs(np.sort(np.concatenate(rows[0])))
        again, n = runs(np.sort(np.concatenate(rows[1])))
        cf = df.copy()
        cf[np.searchsorted(keys, again)] += n
        step, tail = np.divmod(keys, terms)
        return pa.table([names_of((step * parts + part) * terms + tail, 2, terms, sent.value["broad"]), pa.array(df), pa.array(cf)], names=["key", "df", "cf"])

    rows = batches.select("peers", "sizes", "ids", "words").mapInArrow(made, "part int, more int, rows binary")
    return rows.groupBy("part").applyInArrow(tallied, "key string, df long, cf long")


def _counted(run: Callable[[pa.Table], pa.Table]) -> Callable[[pa.Table], pa.Table]:
    """``run`` for parts of keys; for the part of the documents, their sum as a row of peer -1."""

    def f(table: pa.Table) -> pa.Table:
        if table.column("part")[0].as_py() >= 0:
            return run(table)
        n = pc.sum(table.column("docs")).as_py()
        types = (pa.int32(), pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.binary(), pa.binary())
        return pa.table([pa.array([x], t) for x, t in zip((KEYS, -1, 0, 0, n, None, None), types, strict=True)], names=[x.split()[0] for x in ROWS.split(", ")])

    return f


def of_levels(lv: Levels, more: bool = False, owners: int = 0) -> Counts:
    """The same counts of an index that is built; its runs differ in df_max alone, from the least on."""
    number = F.count(F.lit(1)).alias("n")

    def bucketed(rows: DataFrame, *by: str) -> DataFrame:
        """A key is in the first runs; single terms are in all."""
        return rows.groupBy("size", *by, "key", "df").agg(F.count(F.lit(1)).cast("int").alias("bucket")).groupBy("size", *by, "bucket", "df").agg(number)

    local = index.local(lv).withColumnRenamed("local_df", "df")
    occurrences = lv.vocab.where("run = 0").agg(F.sum("cf").alias("n")).first()["n"] or 0
    docs = index.lengths(lv).where("run = 0").count()
    own, below = [0, 0], [0, 0]
    if more:
        lone = index.local_level(lv.run()).agg(F.countDistinct("key").alias("k"), number).first()
        own = [lone["k"], lone["n"]]
        keys = lv.keys.where("run = 0")
        checked = index.parts(keys).join(keys.select(F.col("key").alias("part"), F.col("df").alias("pd"), F.col("class").alias("pc")), "part")
        below = list(checked.agg(number, F.count(F.when(F.expr("pc <> 'broad' or pd < df"), 1))).first())
    keys = stage(bucketed(lv.keys.select("run", "size", "key", "df")), "counts")
    stored = index.stored_by_owner(lv.run(), owners).select("owner_id", F.col("stored").alias("n")) if owners else None
    return Counts(keys, stage(bucketed(local, "peer_id"), "counts"), docs, occurrences, *own, *below, lv.runs.agg(F.min("df_max")).first()[0], stored)
