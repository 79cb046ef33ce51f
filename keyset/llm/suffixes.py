"""Repeated passages by distributed prefix doubling.

A position's rank for a length is a code of the string that starts there; the rank for a
longer string is that of the pair of ranks at the position and at an offset: 1, 2, 4, 8, 16,
25, and at last 50 bytes.  Pairs are sorted and reranked in ranges of the rank, so positions
of equal strings meet, wherever their documents are.  Positions leave as soon as their
string is known to be unique:

* whole texts: a copy of a text with a smaller id is covered at once;
* 25 bytes: of the 26 such strings in a 50-byte window the one of least rank stands for the
  window.  Equal windows choose equal strings, so a window whose chosen string occurs in one
  document only is unique;
* threshold: the remaining windows are ranked by the pair of their halves.

Codes are 64 bits wide: equal strings always meet, and two different ones pass for equal
with a chance of 2**-64 for each pair.

Defined cases: a null or empty text has no bytes; texts shorter than the threshold lose
nothing; of rows with equal id and text all have the same result; rows without an id come
after all others, so they lose what any document with an id has, and nothing to each other.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterable, Iterator
from functools import partial, reduce

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keyset.llm.chunks import NO_ID, Chunk, answered, apart, cut, exchange, ranges_for, raw_bytes, together, write_chunks
from keyset.llm.fingerprints import Tables
from keyset.llm.words import trim
from keyset.shared import release, stage

#: Bytes ranked at once; longer texts are cut into overlapping pieces.
PIECE = 1 << 19
#: The windows' ranks travel in so many passes, each over a part of the ranges: less disk for more computing.
PASSES = 2


def pairs(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Rank of a pair of ranks."""
    x = a * np.uint64(0x9E3779B97F4A7C15)
    x ^= x >> np.uint64(32)
    x += b
    x *= np.uint64(0xD6E8FEB86659FD93)
    x ^= x >> np.uint64(29)
    return x


def doubled(ranks: np.ndarray, have: int, want: int) -> np.ndarray:
    """Ranks for ``want`` bytes from ranks for ``have``: a growing offset, the last one overlapping."""
    while have < want:
        step = min(have, want - have)
        n = max(0, len(ranks) - step)
        ranks = pairs(ranks[:n], ranks[step : step + n])
        have += step
    return ranks


def sliding_min(x: np.ndarray, width: int) -> np.ndarray:
    have = 1
    while have < width:
        step = min(have, width - have)
        n = max(0, len(x) - step)
        x = np.minimum(x[:n], x[step : step + n])
        have += step
    return x


class Windows:
    """Ranks of all windows that lie inside one document, a piece of the chunk at a time."""

    def __init__(self, chunk: Chunk, skip: np.ndarray, threshold: int):
        self.chunk, self.skip, self.threshold, self.half = chunk, skip, threshold, threshold // 2

    def __iter__(self) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
        """(document, position in the chunk, least rank of the halves, rank of the half at the start and at the end)."""
        c, k = self.chunk, self.threshold
        raw = np.frombuffer(c.data, np.uint8)
        keep = np.flatnonzero((c.sizes >= k) & ~self.skip)
        i = 0
        while i < len(keep):
            j, lo = i, int(c.ends[keep[i]] - c.sizes[keep[i]])
            while j + 1 < len(keep) and keep[j + 1] == keep[j] + 1 and c.ends[keep[j + 1]] - lo <= PIECE:
                j += 1
            hi = int(c.ends[keep[j]])
            for a in range(lo, max(lo + 1, hi - k + 1), PIECE):
                b = min(hi, a + PIECE + k - 1)
                half = doubled(Tables.by_byte[raw[a:b]], 1, self.half)
                n = b - a - k + 1
                place = np.arange(a, a + n)
                doc = np.searchsorted(c.ends, place, side="right")
                inside = place + k <= c.ends[doc]
                least = sliding_min(half, k - self.half + 1)[:n]
                yield doc[inside], place[inside], least[inside], np.stack([half[:n][inside], half[k - self.half : k - self.half + n][inside]])
            i = j + 1


def bits(mask: np.ndarray) -> np.ndarray:
    return np.packbits(mask)


def unpack(answers: dict[int, bytes], codes: np.ndarray, n: int) -> np.ndarray:
    """The bits that came back, in the order of the codes that were asked."""
    out, at = np.zeros(len(codes), bool), cut(codes, n)
    for p, raw in answers.items():
        a, b = at[p], at[p + 1]
        out[a:b] = np.unpackbits(np.frombuffer(raw, np.uint8), count=b - a).astype(bool)
    return out


def shared_by_chunks(codes: list[np.ndarray], columns: list[list[np.ndarray]]) -> list[np.ndarray]:
    """For each code: is it in several documents (of one chunk, or of several)."""
    order, group, starts = together(codes)
    several = np.concatenate([c[0] for c in columns])[order].astype(bool)
    size = np.diff(np.append(starts, len(order)))
    yes = (size > 1) | np.bitwise_or.reduceat(several, starts) if len(starts) else np.zeros(0, bool)
    out = np.empty(len(order), bool)
    out[order] = yes[group]
    return [bits(x) for x in apart(out, codes)]


def smaller_elsewhere(codes: list[np.ndarray], columns: list[list[np.ndarray]]) -> list[np.ndarray]:
    """For each code: has another chunk a document with a smaller id than this chunk's smallest."""
    order, group, starts = together(codes)
    ids = np.concatenate([c[0] for c in columns])[order]
    first = np.minimum.reduceat(ids, starts) if len(starts) else ids
    out = np.empty(len(order), bool)
    out[order] = ids > first[group]
    return [bits(x) for x in apart(out, codes)]


def by_code(codes: np.ndarray, docs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Distinct sorted codes, smallest document of each, largest document of each."""
    if not len(codes):
        return codes, docs, docs
    order = np.lexsort((docs, codes))
    codes, docs = codes[order], docs[order]
    new = np.flatnonzero(np.append(True, codes[1:] != codes[:-1]))
    return codes[new], docs[new], docs[np.append(new[1:], len(docs)) - 1]


class Steps:
    """What a chunk asks at each step; a later step repeats an earlier one's codes to read the answers."""

    def __init__(self, threshold: int, n: dict[str, int]):
        self.threshold, self.n = threshold, n

    def texts(self, c: Chunk) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        own = np.array([xxhash.xxh3_64_intdigest(c.text(i)) for i in range(len(c.ids))], np.uint64)
        codes, first, _ = by_code(own, np.arange(len(own)))
        return own, codes, first

    def copies(self, c: Chunk, bytes_by_part: dict[int, bytes]) -> np.ndarray:
        own, codes, first = self.texts(c)
        at = np.searchsorted(codes, own)
        return unpack(bytes_by_part, codes, self.n["texts"])[at] | (c.ids > c.ids[first[at]] if len(own) else np.zeros(0, bool))

    def anchors(self, c: Chunk, windows: Iterable) -> tuple[np.ndarray, np.ndarray]:
        found: list[tuple[np.ndarray, np.ndarray]] = []
        for doc, _, least, _ in windows:
            if len(doc):
                new = np.append(True, (least[1:] != least[:-1]) | (doc[1:] != doc[:-1]))
                found.append((least[new], doc[new]))
        codes, first, last = by_code(np.concatenate([f[0] for f in found]) if found else np.zeros(0, np.uint64), np.concatenate([f[1] for f in found]) if found else np.zeros(0, np.int64))
        return codes, c.ids[first] != c.ids[last] if len(codes) else np.zeros(0, bool)

    def windows(self, windows: Iterable, shared: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(document, position, rank of the whole window) where the chosen string is shared."""
        found = []
        for doc, place, least, halves in windows:
            at = np.searchsorted(shared, least)
            yes = shared[np.minimum(at, len(shared) - 1)] == least if len(shared) else np.zeros(len(least), bool)
            found.append((doc[yes], place[yes], pairs(halves[0][yes], halves[1][yes])))
        return tuple(np.concatenate([f[i] for f in found]) if found else np.zeros(0, k) for i, k in enumerate((np.int64, np.int64, np.uint64)))


def duplicates(docs: DataFrame, threshold: int = 50, id_col: str = "doc_id", text_col: str = "text", with_text: bool = False) -> DataFrame:
    """Per document: n_bytes, n_removed, n_spans, kept_sha256 (and the kept bytes).

    A byte is removed if a string of ``threshold`` bytes covers it that also starts in a
    document with a smaller id.
    """
    if threshold < 2 or threshold % 2:
        raise ValueError("threshold must be even")
    spark = docs.sparkSession
    chunks = write_chunks(docs, id_col, text_col)
    total = raw_bytes(chunks)
    steps = Steps(threshold, {"texts": ranges_for(total / 200), "anchors": ranges_for(total * 0.6), "windows": ranges_for(total)})

    def ask_texts(c: Chunk, _: dict) -> tuple:
        _, codes, first = steps.texts(c)
        return codes, [c.ids[first]]

    copies = stage(exchange(chunks, ask_texts, smaller_elsewhere, ["<i8"], steps.n["texts"]), "copies")

    def ask_anchors(c: Chunk, got: dict) -> tuple:
        codes, several = steps.anchors(c, Windows(c, steps.copies(c, got), threshold))
        return codes, [several.astype(np.uint8)]

    shared = stage(exchange(answered(chunks, copies), ask_anchors, shared_by_chunks, ["u1"], steps.n["anchors"]), "shared")
    release(spark)
    both = copies.select("chunk", F.expr("transform(answers, a -> struct(a.part as part, a.answer as answer)) as copies"))

    def split(r: pd.Series) -> tuple[dict, dict]:
        one = {int(a["part"]): bytes(a["answer"]) for a in r["copies"]} if r["copies"] is not None else {}
        two = {int(a["part"]): bytes(a["answer"]) for a in r["answers"]} if r["answers"] is not None else {}
        return one, two

    def found(c: Chunk, one: dict, two: dict) -> tuple[np.ndarray, tuple[np.ndarray, np.ndarray, np.ndarray]]:
        skip = steps.copies(c, one)
        windows = list(Windows(c, skip, threshold))  # some 40 bytes for each of a chunk's
        codes, _ = steps.anchors(c, windows)
        return skip, steps.windows(windows, codes[unpack(two, codes, steps.n["anchors"])])

    base = chunks.join(both, "chunk", "left").join(shared, "chunk", "left")

    def ask_windows(frames: Iterator[pd.DataFrame], turn: int) -> Iterator[pd.DataFrame]:
        n = steps.n["windows"]
        for f in frames:
            for i in range(len(f)):
                r = f.iloc[i]
                c = Chunk(int(r["chunk"]), r["ids"], r["sizes"], r["data"])
                _, (doc, _, rank) = found(c, *split(r))
                codes, first, _ = by_code(rank, doc)
                ids = c.ids[first]
                low = int(c.ids.min()) if len(c.ids) else 0
                small = int(c.ids.max()) - low < 1 << 32 if len(c.ids) else True
                at = cut(codes, n)
                rows = [(c.number, p, low, codes[a:b].tobytes(), (ids[a:b] - low).astype("<u4" if small else "<i8").tobytes()) for p, (a, b) in enumerate(zip(at, at[1:], strict=False)) if b > a and p % PASSES == turn]
                yield pd.DataFrame(rows, columns=["chunk", "part", "low", "codes", "ids"])
        trim()

    def meet(part: pd.DataFrame) -> pd.DataFrame:
        part = part.sort_values("chunk")
        codes = [np.frombuffer(x, np.uint64) for x in part["codes"]]
        ids = [[(np.frombuffer(x, "<u4" if len(x) == 4 * len(c) else "<i8").astype(np.int64) + low)] for x, c, low in zip(part["ids"], codes, part["low"], strict=True)]
        return pd.DataFrame({"chunk": part["chunk"].to_numpy(), "part": part["part"].to_numpy(), "answer": [a.tobytes() for a in smaller_elsewhere(codes, ids)]})

    met = []
    for turn in range(PASSES):
        sent = base.mapInPandas(partial(ask_windows, turn=turn), "chunk long, part int, low long, codes binary, ids binary")
        met.append(stage(sent.groupBy("part").applyInPandas(meet, "chunk long, part int, answer binary"), "windows"))
        del sent
        release(spark)
    last = reduce(DataFrame.unionByName, met).groupBy("chunk").agg(F.collect_list(F.struct("part", "answer")).alias("last"))

    def finish(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            for i in range(len(f)):
                r = f.iloc[i]
                c = Chunk(int(r["chunk"]), r["ids"], r["sizes"], r["data"])
                skip, (doc, place, rank) = found(c, *split(r))
                codes, first, _ = by_code(rank, doc)
                got = {int(a["part"]): bytes(a["answer"]) for a in r["last"]} if r["last"] is not None else {}
                at = np.searchsorted(codes, rank)
                gone = unpack(got, codes, steps.n["windows"])[at] | (c.ids[doc] > c.ids[first[at]] if len(at) else np.zeros(0, bool))
                change = np.zeros(len(c.data) + 1, np.int32)
                np.add.at(change, place[gone], 1)
                np.add.at(change, place[gone] + threshold, -1)
                whole = skip & (c.sizes >= threshold)
                np.add.at(change, (c.ends - c.sizes)[whole], 1)
                np.add.at(change, c.ends[whole], -1)
                removed = np.cumsum(change[:-1]) > 0
                raw, rows = np.frombuffer(c.data, np.uint8), []
                for k in range(len(c.ids)):
                    own = removed[c.ends[k] - c.sizes[k] : c.ends[k]]
                    kept = raw[c.ends[k] - c.sizes[k] : c.ends[k]][~own].tobytes()
                    n = int(own.sum())
                    spans = int(own[:1].sum() + (own[1:] & ~own[:-1]).sum()) if n else 0
                    rows.append((int(c.ids[k]), len(own), n, spans, hashlib.sha256(kept).hexdigest(), *([kept] if with_text else [])))
                out = pd.DataFrame(rows, columns=[id_col, "n_bytes", "n_removed", "n_spans", "kept_sha256", *(["kept"] if with_text else [])])
                out[id_col] = out[id_col].astype("Int64").mask(c.ids == NO_ID)
                yield out
        trim()

    schema = f"{id_col} long, n_bytes long, n_removed long, n_spans long, kept_sha256 string" + (", kept binary" if with_text else "")
    return base.join(last, "chunk", "left").mapInPandas(finish, schema)
