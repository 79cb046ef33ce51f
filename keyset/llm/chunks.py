"""Documents in chunks of about a megabyte, and an exchange of codes between chunks.

Many operators ask, for millions of codes in a chunk (hashes of strings, words, passages),
what all other chunks know about them.  Here a chunk sends its distinct codes, packed and cut
by hash range, as one row for each range; the tasks of a range see all chunks' codes, and
answer each chunk with an array in the order of its codes.  A code that is frequent inside a
chunk is sent once, so no key has more entries than there are chunks.

The chunks are a written table: what they hold never changes, and every lost task can be
run again.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keyset.llm.words import id_text, trim
from keyset.shared import stage

CHUNK_BYTES = 1 << 20
#: Stands for a null id inside a chunk: such rows come after all others.
NO_ID = (1 << 63) - 1
#: About how many bytes of codes one range holds.
RANGE_BYTES = 4 << 20


class Chunk:
    """Whole documents in ascending id: ids, and the bytes of each text."""

    def __init__(self, number: int, ids: bytes, sizes: bytes, data: bytes):
        self.number = number
        self.ids = np.frombuffer(ids, "<i8")
        self.sizes = np.frombuffer(sizes, "<i8")
        self.data = zstandard.ZstdDecompressor().decompress(data, max_output_size=int(self.sizes.sum()) or 1)
        self.ends = np.cumsum(self.sizes)

    def text(self, i: int) -> bytes:
        return self.data[self.ends[i] - self.sizes[i] : self.ends[i]]


def chunk_of(r: pd.Series) -> Chunk:
    return Chunk(int(r["chunk"]), r["ids"], r["sizes"], r["data"])


def write_chunks(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(chunk, ids, sizes, data, raw): all documents, a document whole in one chunk; a null id is NO_ID."""

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        task, count, held, size = TaskContext.get().partitionId() << 32, 0, [], 0
        pack = zstandard.ZstdCompressor(level=1)

        def row() -> pd.DataFrame:
            held.sort()
            texts = [t for _, t in held]
            return pd.DataFrame({"chunk": [task + count], "ids": [np.array([i for i, _ in held], "<i8").tobytes()], "sizes": [np.array([len(t) for t in texts], "<i8").tobytes()], "data": [pack.compress(b"".join(texts))], "raw": [size]})

        for f in frames:
            for doc, text in zip(f[id_col], f[text_col], strict=True):
                held.append((NO_ID if pd.isna(doc) else int(doc), text.encode("utf-8", "surrogatepass")))
                size += len(held[-1][1])
                if size >= CHUNK_BYTES:
                    yield row()
                    count, held, size = count + 1, [], 0
        if held:
            yield row()
        trim()

    return stage(id_text(docs, id_col, text_col).mapInPandas(run, "chunk long, ids binary, sizes binary, data binary, raw long"), "chunks")


def raw_bytes(chunks: DataFrame) -> int:
    return chunks.agg(F.sum("raw")).first()[0] or 0


def ranges_for(total: float) -> int:
    """Hash ranges for so many bytes of codes."""
    return int(min(1 << 16, max(64, total / RANGE_BYTES)))


def cut(codes: np.ndarray, n: int) -> np.ndarray:
    """Where each of n equal ranges of 64-bit codes begins and ends in sorted codes."""
    edges = np.array([(i << 64) // n for i in range(1, n)], np.uint64)
    return np.concatenate([[0], np.searchsorted(codes, edges), [len(codes)]])


def each(frames: Iterator[pd.DataFrame], make: Callable = chunk_of) -> Iterator[tuple[Chunk, dict[int, bytes]]]:
    """Chunks with the answers that were joined to them, by range; ``make`` reads a chunk from its row."""
    for f in frames:
        for i in range(len(f)):
            r = f.iloc[i]
            got = {int(a["part"]): bytes(a["answer"]) for a in r["answers"]} if "answers" in f and r["answers"] is not None else {}
            yield make(r), got


def exchange(chunks: DataFrame, ask: Callable[[Chunk, dict[int, bytes]], tuple[np.ndarray, list[np.ndarray]]], answer: Callable[[list[np.ndarray], list[list[np.ndarray]]], list[np.ndarray]], kinds: list[str], n: int, make: Callable = chunk_of) -> DataFrame:
    """(chunk, answers): what ``answer`` says to every chunk about the codes it asks for.

    ``ask(chunk, earlier answers)`` gives sorted distinct codes and columns beside them (of the
    numpy ``kinds``); ``answer(codes, columns)`` has, for one range, one entry for each chunk
    and gives back one array for each.
    """

    def send(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for chunk, earlier in each(frames, make):
            codes, columns = ask(chunk, earlier)
            at = cut(codes, n)
            rows = [(chunk.number, p, codes[a:b].tobytes(), b"".join(c[a:b].astype(k).tobytes() for c, k in zip(columns, kinds, strict=True))) for p, (a, b) in enumerate(zip(at, at[1:], strict=False)) if b > a]
            yield pd.DataFrame(rows, columns=["chunk", "part", "codes", "columns"])

    def meet(part: pd.DataFrame) -> pd.DataFrame:
        part = part.sort_values("chunk")
        codes, columns = [np.frombuffer(x, np.uint64) for x in part["codes"]], []
        for own, raw in zip(codes, part["columns"], strict=True):
            at, cols = 0, []
            for k in kinds:
                cols.append(np.frombuffer(raw, k, len(own), at))
                at += cols[-1].nbytes
            columns.append(cols)
        return pd.DataFrame({"chunk": part["chunk"].to_numpy(), "part": part["part"].to_numpy(), "answer": [a.tobytes() for a in answer(codes, columns)]})

    sent = chunks.mapInPandas(send, "chunk long, part int, codes binary, columns binary")
    met = sent.groupBy("part").applyInPandas(meet, "chunk long, part int, answer binary")
    return met.groupBy("chunk").agg(F.collect_list(F.struct("part", "answer")).alias("answers"))


def answered(chunks: DataFrame, answers: DataFrame) -> DataFrame:
    """Chunks with the column ``answers``."""
    return chunks.join(answers, "chunk", "left")


def together(codes: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """All chunks' codes: the order that sorts them, number of the group of equal codes of each, where groups begin."""
    flat = np.concatenate(codes)
    order = np.argsort(flat, kind="stable")
    new = np.ones(len(flat), bool)
    new[1:] = flat[order[1:]] != flat[order[:-1]]
    return order, np.cumsum(new) - 1, np.flatnonzero(new)


def apart(values: np.ndarray, codes: list[np.ndarray]) -> list[np.ndarray]:
    """Values in the order of the concatenated codes, one array for each chunk."""
    return np.split(values, np.cumsum([len(c) for c in codes])[:-1])
