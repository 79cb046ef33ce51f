"""Keys of two and three terms that share a window, made for whole batches of documents at once.

A batch is flat arrays: the positions and numbers of all its marked (broad) occurrences, and
where each document begins.  A step d compares every mark with the d-th after it, for all
documents together; a window of w positions has w - 1 steps at most.  Only distinct keys of a
document leave the worker, as numbers.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import DataFrame

#: Marks that are expanded together; a longer document stands alone.
MARKS_AT_ONCE = 100_000


class Marks:
    """Marks of several documents: document, position and number of each."""

    def __init__(self, doc: np.ndarray, pos: np.ndarray, num: np.ndarray, window: int):
        self.doc, self.pos, self.num, self.window = doc, pos, num, window

    def step(self, d: int) -> np.ndarray:
        """Whether a mark and the d-th after it are two terms of one window."""
        a, b = slice(0, len(self.doc) - d), slice(d, len(self.doc))
        return (self.doc[a] == self.doc[b]) & (self.pos[b] - self.pos[a] < self.window) & (self.num[a] != self.num[b])

    def codes(self, at: np.ndarray, d: int) -> np.ndarray:
        x, y = self.num[at], self.num[at + d]
        return (np.minimum(x, y) << 32) | np.maximum(x, y)

    def steps(self) -> range:
        return range(1, min(self.window, len(self.doc)))


def distinct(doc: np.ndarray, columns: list[np.ndarray]) -> list[np.ndarray]:
    """Distinct rows (document, columns), in order."""
    low = [int(c.min()) if len(c) else 0 for c in columns]
    width = [int(c.max()) - m + 1 if len(c) else 1 for c, m in zip(columns, low, strict=True)]
    total = int(doc.max()) + 1 if len(doc) else 1
    for w in width:
        total *= w
    if total < 1 << 62:  # one number for a row
        key = doc.astype(np.int64)
        for c, m, w in zip(columns, low, width, strict=True):
            key = key * w + (c - m)
        key = np.unique(key)
        out = []
        for m, w in zip(reversed(low), reversed(width), strict=True):
            key, c = np.divmod(key, w)
            out.append(c + m)
        return [key, *reversed(out)]
    order = np.lexsort((*reversed(columns), doc))
    rows = [x[order] for x in (doc, *columns)]
    new = np.ones(len(order), bool)
    if len(order):
        new[1:] = np.any([x[1:] != x[:-1] for x in rows], axis=0)
    return [x[new] for x in rows]


def pairs_of(m: Marks, asked: np.ndarray | None = None) -> list[np.ndarray]:
    """(document, code) of all pairs of terms that share a window, or of those that are asked for."""
    doc, code = [], []
    for d in m.steps():
        at = np.flatnonzero(m.step(d))
        own = m.codes(at, d)
        if asked is not None:
            yes = among(own, asked)
            at, own = at[yes], own[yes]
        doc.append(m.doc[at])
        code.append(own)
    if not doc:
        return [np.zeros(0, np.int64)] * 2
    # the two halves apart: their products stay small enough for one number
    doc, code = np.concatenate(doc), np.concatenate(code)
    at, high, low = distinct(doc, [code >> 32, code & 0xFFFFFFFF])
    return [at, (high << 32) | low]


def triples_of(m: Marks, wide: np.ndarray) -> list[np.ndarray]:
    """(document, code of the two least, greatest) of terms that share a window and whose pairs are all in ``wide``."""
    broad: dict[int, np.ndarray] = {}
    for d in m.steps():
        yes = m.step(d)
        at = np.flatnonzero(yes)
        own = m.codes(at, d)
        yes[at] = among(own, wide)
        broad[d] = yes
    doc, cols = [], []
    for e in m.steps():
        for d in range(1, e):
            n = len(m.doc) - e
            at = np.flatnonzero(broad[d][:n] & broad[e][:n] & broad[e - d][d : d + n])
            if len(at):
                doc.append(m.doc[at])
                cols.append(np.sort(np.stack([m.num[at], m.num[at + d], m.num[at + e]]), axis=0))
    if not doc:
        return [np.zeros(0, np.int64)] * 3
    rows = np.concatenate(cols, axis=1)
    at, a, b, c = distinct(np.concatenate(doc), [rows[0], rows[1], rows[2]])
    return [at, (a << 32) | b, c]


def among(codes: np.ndarray, chosen: np.ndarray) -> np.ndarray:
    """Whether each code is one of the sorted chosen ones."""
    place = np.searchsorted(chosen, codes)
    return (place < len(chosen)) & (chosen[np.minimum(place, len(chosen) - 1)] == codes) if len(chosen) else np.zeros(len(codes), bool)


def expanded(marks: DataFrame, window: int, wide: Broadcast | None = None, asked: Broadcast | None = None) -> DataFrame:
    """(run, doc_id, peer_id, code[, third]) from (run, doc_id, peer_id, pos, num): pairs, or with ``wide`` triples.

    ``wide`` has for every run its sorted codes of broad pairs, ``asked`` the sorted codes of the only pairs to make.
    """
    schema = "run int, doc_id long, peer_id int, code long" + (", third long" if wide is not None else "")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            runs, sizes = b.column("run").to_numpy(), np.diff(b.column("pos").offsets.to_numpy())
            pos, num = (b.column(c).flatten().to_numpy().astype(np.int64) for c in ("pos", "num"))
            ends = np.cumsum(sizes)
            first = 0
            while first < len(sizes):
                last = first + 1
                before = ends[first] - sizes[first]
                while last < len(sizes) and runs[last] == runs[first] and ends[last] - before <= MARKS_AT_ONCE:
                    last += 1
                part = slice(before, ends[last - 1])
                m = Marks(np.repeat(np.arange(last - first), sizes[first:last]), pos[part], num[part], window)
                at, *out = pairs_of(m, None if asked is None else asked.value) if wide is None else triples_of(m, wide.value.get(int(runs[first]), np.zeros(0, np.int64)))
                rows = pa.array(at + first)
                yield pa.RecordBatch.from_arrays([b.column(c).take(rows) for c in ("run", "doc_id", "peer_id")] + [pa.array(x, pa.int64()) for x in out], names=[f.split()[0] for f in schema.split(", ")])
                first = last

    return marks.select("run", "doc_id", "peer_id", "pos", "num").mapInArrow(run, schema)


def pair_counts(marks: DataFrame, window: int) -> DataFrame:
    """(run, code, n): how often two terms share a window, summed inside a batch."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            runs, sizes = b.column("run").to_numpy(), np.diff(b.column("pos").offsets.to_numpy())
            pos, num = (b.column(c).flatten().to_numpy().astype(np.int64) for c in ("pos", "num"))
            m = Marks(np.repeat(np.arange(len(sizes)), sizes), pos, num, window)
            for one in np.unique(runs):
                mine = np.repeat(runs == one, sizes)
                found = [m.codes(at, d) for d in m.steps() if len(at := np.flatnonzero(m.step(d) & mine[: len(mine) - d]))]
                code, n = np.unique(np.concatenate(found) if found else np.zeros(0, np.int64), return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(code), one, np.int32)), pa.array(code), pa.array(n.astype(np.int64))], names=["run", "code", "n"])

    return marks.select("run", "pos", "num").mapInArrow(run, "run int, code long, n long")
