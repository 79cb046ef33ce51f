"""Frequencies of pairs of terms that share a wide window, counted by blocks of terms.

In a wide window the pairs of a document are many more than its terms, so they never leave a worker: terms are dealt
to groups, and a block of two groups gets every document's terms of these, as sorted differences.  A block makes its
pairs, a range of first terms at a time, and counts them.  Documents that are longer than the window send their
distinct pairs to the blocks instead.  Every pair is counted.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keyset.config import IndexParams
from keyset.operators.counts import Batch, by_peer, chosen, encoded, pairs_of, runs, squeeze_sorted, unsqueeze_sorted
from keyset.shared import spread, stage

#: Groups of terms, and the (document, term) rows that a block holds, about: with more of them there are more groups.
GROUPS, ROWS_OF_BLOCK = 12, 12_000_000
#: Pairs that a block makes at once.
PAIRS_AT_ONCE = 1_000_000


def block_of(i: int, j: int, groups: int) -> int:
    """The number of the block of two groups, i <= j."""
    return i * groups + j


def split_documents(m: Batch, window: int) -> tuple[np.ndarray, np.ndarray]:
    """Which marks are of documents all of whose marks share a window, and of the others."""
    first = np.flatnonzero(np.diff(m.doc, prepend=-1))
    last = np.append(first[1:], len(m.doc)) - 1
    whole = np.repeat(m.place[last] - m.place[first] < window, last - first + 1)
    return np.flatnonzero(whole), np.flatnonzero(~whole)


def pieces(m: Batch, window: int, terms: int, groups: int) -> Iterator[tuple[int, bytes, bytes | None, bool]]:
    """(block, rows of the first group, rows of the second, False), and (block, pairs, None, True) of longer documents."""
    width = -(-terms // groups)
    whole, longer = split_documents(m, window)
    if len(whole):
        _, doc = np.unique(m.doc[whole], return_inverse=True)
        rows, _ = runs(np.sort(doc * terms + m.num[whole]))
        doc, num = np.divmod(rows, terms)
        own, group = np.divmod(num, groups)
        lists = [squeeze_sorted(doc[of] * width + own[of]) if len(of := np.flatnonzero(group == g)) else None for g in range(groups)]
        for i in range(groups):
            for j in range(i, groups):
                if lists[i] is not None and lists[j] is not None:
                    yield block_of(i, j, groups), lists[i], None if i == j else lists[j], False
    m.doc, m.place, m.num = m.doc[longer], m.place[longer], m.num[longer]
    for chunk in m.chunks():
        _, code = pairs_of(*chunk, window, terms)
        a, b = np.divmod(code, terms)
        swap = a % groups > b % groups
        a, b = np.where(swap, b, a), np.where(swap, a, b)
        block, key = block_of(a % groups, b % groups, groups), (a // groups) * width + b // groups
        order = np.lexsort((key, block))
        block, key = block[order], key[order]
        at, n = runs(block)
        for k, end, size in zip(at, np.cumsum(n), n, strict=True):
            yield int(k), squeeze_sorted(key[end - size : end]), None, True


def to_blocks(batches: DataFrame, window: int, terms: int, groups: int, sent) -> DataFrame:
    """(block, x, y, pairs) of all documents."""

    def run(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        types, names = (pa.int32(), pa.binary(), pa.binary(), pa.bool_()), ["block", "x", "y", "pairs"]
        for b in rows:
            for i in range(len(b)):
                out = list(pieces(Batch(b.slice(i, 1), sent.value["broad"], sent.value["very"], window), window, terms, groups))
                if out:
                    yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*out, strict=True), types, strict=True)], names=names)

    return batches.select("peers", "sizes", "ids", "words").mapInArrow(run, "block int, x binary, y binary, pairs boolean")


class Block:
    """The documents' terms of two groups, or of one with itself, and pairs that are made already."""

    def __init__(self, table: pa.Table, width: int, groups: int):
        block = table.column("block")[0].as_py()
        same, self.width = block // groups == block % groups, width
        firsts, seconds, made, docs = [], [], [np.zeros(0, np.int64)], 0
        for x, y, pairs in zip(*(table.column(c).to_pylist() for c in ("x", "y", "pairs")), strict=True):
            if pairs:
                made.append(unsqueeze_sorted(x))
                continue
            first = np.divmod(unsqueeze_sorted(x), width)
            second = first if same else np.divmod(unsqueeze_sorted(y), width)
            for held, (doc, term) in ((firsts, first), (seconds, second)):
                held.append(((doc + docs).astype(np.int32), term.astype(np.uint32)))
            docs += int(max(first[0][-1], second[0][-1])) + 1
        self.made = np.sort(np.concatenate(made))
        none = (np.zeros(0, np.int32), np.zeros(0, np.uint32))
        doc, term = (np.concatenate(x) for x in zip(*(firsts or [none]), strict=True))
        other, self.partners = (doc, term) if same else (np.concatenate(x) for x in zip(*(seconds or [none]), strict=True))
        ends = np.cumsum(np.bincount(other, minlength=docs))
        # partners are all of the document's in the other group, or those after the term in its own
        order = np.argsort(term, kind="stable")
        doc, self.term = doc[order], term[order]
        self.start = order + 1 if same else np.append(0, ends)[doc]
        self.size = ends[doc] - self.start

    def ranges(self) -> Iterator[tuple[int, int]]:
        """Ranges of first terms with about as many pairs as are made at once."""
        n = np.bincount(self.term, self.size, self.width) + np.bincount(self.made // self.width, minlength=self.width)
        ends, low = np.cumsum(n), 0
        while low < self.width:
            before = ends[low - 1] if low else 0
            high = max(low + 1, int(np.searchsorted(ends, before + PAIRS_AT_ONCE, "right")))
            yield low, min(high, self.width)
            low = high

    def pairs(self, low: int, high: int) -> np.ndarray:
        """The sorted pairs of the documents with first terms of a range, counted from its begin."""
        at = slice(*np.searchsorted(self.term, (low, high)))
        size, kind = self.size[at], np.uint32 if (high - low) * self.width < 1 << 32 else np.int64
        place = np.repeat(self.start[at] - (np.cumsum(size) - size), size)
        place += np.arange(len(place))
        code = np.repeat((self.term[at] - np.uint32(low)).astype(kind) * kind(self.width), size)
        code += self.partners[place]
        made = self.made[slice(*np.searchsorted(self.made, (low * self.width, high * self.width)))]
        if len(made):
            code = np.concatenate([code, (made - low * self.width).astype(kind)])
        code.sort()
        return code


def tally(width: int, groups: int) -> Callable[[pa.Table], pa.Table]:
    """(df, n): how many pairs of a block have a frequency."""

    def run(table: pa.Table) -> pa.Table:
        block, n = Block(table, width, groups), np.zeros(1, np.int64)
        for low, high in block.ranges():
            own = np.bincount(lengths(block.pairs(low, high)))
            n, own = (n, own) if len(n) >= len(own) else (own, n)
            n[: len(own)] += own
        df = np.flatnonzero(n)
        return pa.table([pa.array(df, pa.int64()), pa.array(n[df], pa.int64())], names=["df", "n"])

    return run


def lengths(x: np.ndarray) -> np.ndarray:
    """How often each value of a sorted array is there."""
    if not len(x):
        return np.zeros(0, np.int64)
    ends = np.flatnonzero(x[1:] != x[:-1]) + 1
    return np.diff(ends, prepend=0, append=len(x))


def one_row_each(docs: DataFrame) -> DataFrame:
    """(doc_id, terms) where rows that share an id are one document."""
    ids = docs.groupBy("doc_id").agg(F.count(F.lit(1)).alias("n"))
    if ids.where("n > 1").isEmpty():
        return docs
    more = ids.where("n > 1").select("doc_id")
    some = docs.join(more, "doc_id", "left_semi").groupBy("doc_id").agg(F.flatten(F.collect_list("terms")).alias("terms"))
    return docs.join(more, "doc_id", "left_anti").unionByName(some)


def pair_frequencies(docs: DataFrame, p: IndexParams, window: int) -> DataFrame:
    """(df, n): how many pairs of broad terms share a window in how many documents of (doc_id, terms).

    Rows that share an id are one document, in which the one's terms come after the other's.
    """
    batches = stage(encoded(spread(one_row_each(docs.select("doc_id", "terms"))), p), "encoded")
    vocab = stage(by_peer(batches).groupBy("term").agg(F.sum("cf").alias("cf"), F.sum("df").alias("df")), "vocab")
    broad, very = chosen(vocab, p, p.df_max)
    names, rows = broad.column("term").combine_chunks(), int(np.sum(broad.column("df").to_numpy()))
    terms, groups = max(1, len(names)), max(GROUPS, -(-2 * rows // ROWS_OF_BLOCK))
    sent = docs.sparkSession.sparkContext.broadcast({"broad": names, "very": very})
    made = to_blocks(batches, window, terms, groups, sent).repartition(groups * (groups + 1) // 2, "block")
    return stage(made.groupBy("block").applyInArrow(tally(-(-terms // groups), groups), "df long, n long"), "counted").groupBy("df").agg(F.sum("n").alias("n"))

