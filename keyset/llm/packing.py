"""Packing along a space-filling curve.

Every whole document is tokenised; a hashed projection of its tokens gives a point in a few
dimensions, and the point's place on the Hilbert curve is the sort key.  Spark range-sorts by
that key; every range lays its documents end to end and cuts the stream at the context
length, so neighbours on the curve share sequences.  What is left at the end of a range is
cut into lengths that are powers of two, so no id of padding is needed there either.

Defined cases: null or empty text is the end id alone; equal texts are neighbours; documents
of any length are cut freely; a repeated row is packed once for each time it occurs.
"""

from __future__ import annotations

import base64
import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keyset.llm.bpe import batches
from keyset.llm.words import id_text, trim
from keyset.shared import stage

DIMS, BITS = 4, 15
#: Characters that pattern engines may class differently; such texts go to the library whole.
ODD = (*"\x1c\x1d\x1e\x1f\x85\u180e\ufeff", "<|endoftext|>")


class Words:
    """Ids of whole texts as a ``tokenizers`` file gives them.

    The same vocabulary as a rank file is encoded by the faster library; texts with characters
    that the two might class differently, and all texts without a rank file, by the first.
    """

    def __init__(self, path: str, pattern: str, ranks_path: str | None = None):
        from tokenizers import Tokenizer

        self.lib, self.fast = Tokenizer.from_file(path), None
        self.lib.encode_special_tokens = True
        if ranks_path:
            import tiktoken

            with open(ranks_path, "rb") as f:
                ranks = {base64.b64decode(a): int(b) for a, b in (x.split() for x in f if x.strip())}
            self.fast = tiktoken.Encoding("own", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})

    def ids(self, texts: list[str]) -> Iterator[np.ndarray]:
        for text in texts:
            if self.fast is None or any(x in text for x in ODD):
                yield np.array(self.lib.encode(text, add_special_tokens=False).ids, "<u4")
            else:
                # a list is made faster, an array takes less memory
                yield np.array(self.fast.encode_ordinary(text), "<u4") if len(text) < 1 << 20 else self.fast.encode_to_numpy(text, disallowed_special=())


_words: dict[tuple, Words] = {}


def directions(size: int) -> np.ndarray:
    """A fixed pseudo-random direction for each id (a multiplicative hash, no training)."""
    with np.errstate(over="ignore"):
        x = np.arange(size * DIMS, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15) + np.uint64(0x632BE59BD9B4E019)
        x = (x ^ (x >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)
        x ^= x >> np.uint64(32)
    return ((x >> np.uint64(40)).astype(np.float32) / np.float32(1 << 23) - 1).reshape(size, DIMS)


def hilbert(points: np.ndarray, bits: int) -> np.ndarray:
    """Index on the Hilbert curve of integer points (rows), whole columns at a time."""
    x = [points[:, i].astype(np.int64) for i in range(points.shape[1])]
    n = len(x)
    for level in range(bits - 1, 0, -1):  # from coarse to fine: undo the rotations of the curve
        q, mask = 1 << level, (1 << level) - 1
        for i in range(n):
            high = (x[i] & q) != 0
            swap = np.where(high, 0, (x[0] ^ x[i]) & mask)
            x[0] = np.where(high, x[0] ^ mask, x[0] ^ swap)
            x[i] = x[i] ^ swap if i else x[i]
    for i in range(1, n):
        x[i] = x[i] ^ x[i - 1]
    turn = np.zeros_like(x[0])
    for level in range(bits - 1, 0, -1):
        turn = np.where(x[n - 1] & (1 << level), turn ^ ((1 << level) - 1), turn)
    key = np.zeros_like(x[0])
    for level in range(bits - 1, -1, -1):
        for i in range(n):
            key = (key << 1) | (((x[i] ^ turn) >> level) & 1)
    return key


def id_type(path: str) -> str:
    """How the ids of a vocabulary file are stored: 16 bits where they fit."""
    from tokenizers import Tokenizer

    return "<u2" if Tokenizer.from_file(path).get_vocab_size() + 1 <= 1 << 16 else "<u4"


def tokens(docs: DataFrame, path: str, pattern: str, end_id: int = 0, id_col: str = "doc_id", text_col: str = "text", ranks_path: str | None = None) -> DataFrame:
    """(id, curve long, ids binary): ids as little-endian 16 or 32 bit numbers, the end id last."""

    kind = id_type(path)

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        key = (path, pattern, ranks_path)
        if key not in _words:
            _words[key] = Words(*key)
        own = _words[key]
        ways = [w.astype(np.float64) for w in directions(own.lib.get_vocab_size() + 1).T]  # a column is summed faster than rows are
        for f in frames:
            texts = f[text_col].tolist()
            for s in batches(texts):
                packed, points = [], []
                for ids in own.ids(texts[s]):
                    total = np.array([sum(w.take(ids[k : k + 65536]).sum() for k in range(0, len(ids), 65536)) for w in ways], np.float64)
                    points.append(total / max(1.0, len(ids)) ** 0.5)
                    packed.append(np.append(ids, end_id).astype(kind).tobytes())
                cells = np.floor((np.tanh(np.array(points)) + 1) / 2 * ((1 << BITS) - 1)).astype(np.int64)
                yield pd.DataFrame({id_col: f[id_col].iloc[s].to_numpy(), "curve": hilbert(cells, BITS), "ids": packed})
        trim()

    return id_text(docs, id_col, text_col).mapInPandas(run, f"{id_col} long, curve long, ids binary")


def powers(n: int) -> list[int]:
    """The powers of two that sum to n, largest first."""
    return [1 << b for b in range(n.bit_length() - 1, -1, -1) if n >> b & 1]


def lay_out(sizes: list[int], context: int) -> list[tuple[int, int, int, int, int]]:
    """(document, start, length, sequence, offset) of documents laid end to end."""
    total = sum(sizes)
    room = [context] * (total // context) + powers(total % context)
    out, seq, at = [], 0, 0
    for d, n in enumerate(sizes):
        start = 0
        while start < n:
            length = min(n - start, room[seq] - at)
            out.append((d, start, length, seq, at))
            start, at = start + length, at + length
            if at == room[seq]:
                seq, at = seq + 1, 0
    return out


def pack(docs: DataFrame, path: str, pattern: str, context: int = 1024, end_id: int = 0, id_col: str = "doc_id", text_col: str = "text", ranks_path: str | None = None) -> DataFrame:
    """Pieces of all documents: id, start, length, ids_crc32, doc_tokens, sequence_id, offset.

    The tokens are written once to the shared folder, as sampling for the range sort and the
    sort itself both read them.
    """
    if context & (context - 1):
        raise ValueError("context must be a power of two")
    kind = id_type(path)
    made = stage(tokens(docs, path, pattern, end_id, id_col, text_col, ranks_path), "tokens")
    n = max(8, int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")))

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        first = TaskContext.get().partitionId() << 40
        used, held_ids, held = 0, [], []  # documents wait until they fill whole sequences

        def flush(last: bool) -> Iterator[pd.DataFrame]:
            nonlocal used, held_ids, held
            rows, rest = [], None
            for d, start, length, seq, at in lay_out([len(h) - skip for h, skip in held], context):
                full, skip = held[d]
                if not last and seq >= whole:
                    rest = (d, start + skip) if rest is None else rest
                    continue
                piece = full[start + skip : start + skip + length]
                rows.append((held_ids[d], start + skip, length, zlib.crc32(piece.astype("<u4").tobytes()), len(full), first + used + seq, at))
            if rows:
                yield pd.DataFrame(rows, columns=[id_col, "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"])
            used += whole
            if rest is None:
                held_ids, held = [], []
            else:
                d, skip = rest
                held_ids, held = held_ids[d:], [(held[d][0], skip), *held[d + 1 :]]

        waiting = 0
        for f in frames:
            for doc, ids in zip(f[id_col], f["ids"], strict=True):
                held_ids.append(doc)
                held.append((np.frombuffer(ids, kind), 0))
                waiting += len(held[-1][0])
                if waiting >= 512 * context:
                    whole = waiting // context
                    yield from flush(False)
                    waiting -= whole * context
        whole = waiting // context
        yield from flush(True)
        trim()

    schema = f"{id_col} long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"
    ordered = made.repartitionByRange(n, "curve", id_col).sortWithinPartitions("curve", F.xxhash64("ids"), id_col)
    return ordered.select(id_col, "ids").mapInPandas(run, schema)
