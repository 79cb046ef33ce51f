"""Context-triggered piecewise hashing of documents and of their edited texts.

A rolling hash of the last seven bytes decides where pieces end, so that an edit changes
only the pieces near it.  Every piece gives one character of a signature; a fingerprint has
the signatures for a block size and for its double, so that texts of somewhat different
length can still be compared.  Two fingerprints are as alike as the edit distance (inserts
and deletes) of their signatures at a common block size says, if they share a run of
characters at all.

Defined cases: null is the empty text; the fingerprint of the empty text is "3::", alike 1.0
to itself and 0.0 to any other; equal texts have equal fingerprints and are alike 1.0.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from keyset.llm.words import id_text

WINDOW, SHORTEST, PIECES, RUN = 7, 3, 64, 5
ALPHABET = np.frombuffer(b"ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/", np.uint8)
STEP = 1 << 20
_PRIME, _INVERSE = 0x9E3779B97F4A7C15, pow(0x9E3779B97F4A7C15, -1, 1 << 64)


def _powers(base: int, n: int) -> np.ndarray:
    out = np.full(n, base, np.uint64)
    out[0] = 1
    with np.errstate(over="ignore"):
        return np.multiply.accumulate(out)


class Tables:
    """Grows with the longest text seen; shared by all texts of a worker."""

    up, down = _powers(_PRIME, 4096), _powers(_INVERSE, 4096)
    by_byte = np.array([int.from_bytes(hashlib.blake2b(bytes([b]), digest_size=8).digest(), "little") for b in range(256)], np.uint64)

    @classmethod
    def fit(cls, n: int) -> None:
        if n > len(cls.up):
            cls.up, cls.down = _powers(_PRIME, 2 * n), _powers(_INVERSE, 2 * n)


def rolling(data: np.ndarray) -> np.ndarray:
    """Hash of the last WINDOW bytes at each place (fewer at the start)."""
    c = Tables.by_byte[data].astype(np.uint32)
    out = c.copy()
    for j in range(1, WINDOW):
        out[j:] += c[:-j] * np.uint32((2 * j + 1) * 0x01000193 & 0xFFFFFFFF | 1)
    out ^= out >> np.uint32(15)
    out *= np.uint32(0x2C1B3C6D)
    return out ^ (out >> np.uint32(13))


def signature(data: np.ndarray, roll: np.ndarray, block: int, most: int) -> str:
    """One character per piece; what lies behind piece number ``most`` is one last piece."""
    n = len(data)
    if not n:
        return ""
    ends = np.flatnonzero(roll < np.uint32((1 << 32) // block - 1))[: most - 1] + 1
    if not len(ends) or ends[-1] != n:
        ends = np.append(ends, n)
    Tables.fit(min(n, STEP) + 1)
    with np.errstate(over="ignore"):
        total, sums = np.uint64(0), np.empty(len(ends) + 1, np.uint64)
        sums[0], lo, scale = 0, 0, np.uint64(1)
        for k in range(0, n, STEP):  # prefix sums, a step at a time for long texts
            part = Tables.by_byte[data[k : k + STEP]] * Tables.down[: len(data[k : k + STEP])]
            run = np.cumsum(part, dtype=np.uint64) * scale + total
            hi = np.searchsorted(ends, k + len(part), side="right")
            sums[lo + 1 : hi + 1] = run[ends[lo:hi] - 1 - k]
            total, lo = run[-1], hi
            scale = scale * np.uint64(pow(_INVERSE, STEP, 1 << 64))
        starts = np.concatenate([[0], ends[:-1]])
        up = Tables.up[starts] if n <= STEP else np.array([pow(_PRIME, int(s), 1 << 64) for s in starts], np.uint64)
        h = (sums[1:] - sums[:-1]) * up
        h = (h ^ (h >> np.uint64(31))) * np.uint64(0x94D049BB133111EB)
    return ALPHABET[(h >> np.uint64(58)).astype(np.int64)].tobytes().decode()


def fingerprint(text: str) -> str:
    """block:signature at block:signature at twice the block."""
    data = np.frombuffer(text.encode("utf-8", "surrogatepass"), np.uint8)
    with np.errstate(over="ignore"):
        roll = rolling(data) if len(data) else np.empty(0, np.uint32)
    block = SHORTEST
    while block * PIECES < len(data):
        block *= 2
    first = signature(data, roll, block, PIECES)
    while block > SHORTEST and len(first) < PIECES // 2:  # few boundaries met: finer pieces
        block //= 2
        first = signature(data, roll, block, PIECES)
    return f"{block}:{first}:{signature(data, roll, block * 2, PIECES // 2)}"


def common(a: str, b: str) -> int:
    """Length of the longest common subsequence, a machine word of columns at a time."""
    places: dict[str, int] = {}
    for i, c in enumerate(a):
        places[c] = places.get(c, 0) | 1 << i
    full = (1 << len(a)) - 1
    v = full
    for c in b:
        u = v & places.get(c, 0)
        v = ((v + u) | (v - u)) & full
    return len(a) - v.bit_count()


def alike_signatures(a: str, b: str) -> float:
    """1 - edit distance / characters, 0 if no run of RUN characters is shared."""
    if a == b:
        return 1.0
    run = min(RUN, len(a), len(b))
    if not run or {a[i : i + run] for i in range(len(a) - run + 1)}.isdisjoint(b[i : i + run] for i in range(len(b) - run + 1)):
        return 0.0
    return 2 * common(a, b) / (len(a) + len(b))


def likeness(x: str, y: str) -> float:
    """From 0 to 1: the best of the block sizes that both fingerprints have."""
    if x == y:
        return 1.0
    (bx, x1, x2), (by, y1, y2) = x.split(":"), y.split(":")
    if not x1 or not y1:
        return 0.0
    bx, by = int(bx), int(by)
    pairs = [(p, q) for i, p in ((bx, x1), (2 * bx, x2)) for j, q in ((by, y1), (2 * by, y2)) if i == j and p and q]
    return max([0.0, *(min(alike_signatures(p, q), 1 - 1 / (len(p) + len(q))) for p, q in pairs)])


def edited(text: str, following: str) -> str:
    """The last third of the text replaced by the beginning of the next."""
    k = len(text) // 3
    return text[: len(text) - k] + following[:k] if k else text


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, fingerprint) of every whole text."""

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            yield pd.DataFrame({id_col: f[id_col], "fingerprint": [fingerprint(t) for t in f[text_col]]})

    return id_text(docs, id_col, text_col).mapInPandas(run, f"{id_col} long, fingerprint string")


def with_next(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> tuple[DataFrame, int]:
    """Documents dealt to ranges of the id, and a copy of each range's first document in the range before.

    The ranges come from quantiles of the id, so each holds about as many rows; only one row
    for each range is moved twice, and no window over all rows is needed.
    """
    spark = docs.sparkSession
    n = 4 * max(8, int(spark.conf.get("spark.sql.shuffle.partitions")))
    base = id_text(docs, id_col, text_col)
    cuts = sorted({int(x) for x in base.select(id_col).approxQuantile(id_col, [i / n for i in range(1, n)], 0.2 / n)})
    below = F.expr(f"size(filter(array({','.join(f'{c}L' for c in cuts)}), c -> c < {id_col}))") if cuts else F.lit(0)
    bucket = F.lit(len(cuts)) - below  # the part with the largest ids comes first
    dealt = base.withColumn("part", bucket)
    heads = sorted(tuple(r) for r in dealt.groupBy("part").agg(F.max(id_col).alias("head")).collect())  # one row for each range
    if not heads:
        return dealt.withColumn("ghost", F.lit(False)), 0
    to = {head: heads[i - 1][0] for i, (_, head) in enumerate(heads)}  # the first range's head follows the last document
    ghosts = base.where(F.col(id_col).isin(*to)).withColumn("part", F.create_map(*[F.lit(x) for kv in to.items() for x in kv])[F.col(id_col)].cast("int"))
    return dealt.withColumn("ghost", F.lit(False)).unionByName(ghosts.withColumn("ghost", F.lit(True))), n


def edits(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Fingerprints of every text and of its edited text, and how alike they are."""
    dealt, n = with_next(docs, id_col, text_col)

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        names = [id_col, "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next"]
        before = None  # (part, id, text, fingerprint) of the document whose next one is awaited
        for f in frames:
            rows = []
            for part, ghost, doc, text in zip(f["part"], f["ghost"], f[id_col], f[text_col], strict=True):
                own = fingerprint(text)
                if before is not None and before[0] == part:
                    _, d, t, p = before
                    new = edited(t, text)
                    q = fingerprint(new) if new != t else p
                    rows.append((d, len(t), hashlib.sha256(new.encode("utf-8", "surrogatepass")).hexdigest(), p, q, likeness(p, q), likeness(p, own)))
                before = None if ghost else (part, doc, text, own)
            yield pd.DataFrame(rows, columns=names)

    schema = T.StructType([T.StructField(c, t()) for c, t in ((id_col, T.LongType), ("n_chars", T.LongType), ("edited_sha256", T.StringType), ("fingerprint", T.StringType), ("edited_fingerprint", T.StringType), ("near_edited", T.DoubleType), ("near_next", T.DoubleType))])
    put = dealt.repartition(n // 4, "part") if n else dealt
    return put.sortWithinPartitions("part", "ghost", F.desc(id_col), text_col).mapInPandas(run, schema)
