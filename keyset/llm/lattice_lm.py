"""Language-model scores from subword lattices.

Every token (a word, or the end of a document) of the training documents is counted.  A word's
lattice has an edge for every piece of an existing subword vocabulary that its spelling
contains, and, if it is a training word, one more edge for the whole word.  The probability of
the word is the sum over all ways through the lattice of the product of the edges' unigram
probabilities, by a forward recursion in log space; the whole word and the spellings share the
mass as often as new words turn up (distinct words for each word of the training texts).  The
pieces' scores are those of the vocabulary's order, weighted by the distinct training words.

The texts are cut into words once; what later passes read are a chunk's distinct words and the
number of the word of every token.  Counts meet by word in the exchange of chunks; what
travels grows with the documents.  Only the scores of the vocabulary's pieces, whose number is
fixed, go through the driver.

Defined cases: a null or empty text is the end token alone; without training documents all
counts are zero and pieces are as likely as the vocabulary's order makes them; repeated rows
count each time; words are compared by 64-bit codes; a row without an id is scored, counts as
held out and teaches nothing.
"""

from __future__ import annotations

import base64
import math
import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import xxhash
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keyset.llm.chunks import CHUNK_BYTES, NO_ID, answered, apart, each, exchange, ranges_for, together
from keyset.llm.words import id_text
from keyset.shared import release, stage

FOLD, HELD_OUT = 7, 2
#: Words over so many bytes go through the recursion one at a time; others together, so many at once.
LONG_WORD, STRINGS_AT_ONCE = 64, 16_384


def is_held_out(ids: np.ndarray) -> np.ndarray:
    """A row without an id is scored, and nothing is learnt from it."""
    return np.array([i == NO_ID or zlib.crc32(str(int(i)).encode()) % FOLD == HELD_OUT for i in ids], bool)


class Words:
    """A chunk as its distinct words in the order of their codes, and for every token the number of its word."""

    def __init__(self, number: int, ids: bytes, sizes: bytes, words: bytes, flat: bytes):
        self.number, self.ids, self.sizes = number, np.frombuffer(ids, "<i8"), np.frombuffer(sizes, "<i8")
        unpack = zstandard.ZstdDecompressor()
        total = int(self.sizes.sum())
        self.flat = np.frombuffer(unpack.decompress(flat, max_output_size=4 * total or 1), "<u4")
        self.words = unpack.decompressobj().decompress(words).split()
        self.codes = np.fromiter(map(xxhash.xxh3_64_intdigest, self.words), np.uint64, len(self.words))


def words_of(r: pd.Series) -> Words:
    return Words(int(r["chunk"]), r["ids"], r["sizes"], r["words"], r["flat"])


def write_words(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(chunk, ids, sizes, words, flat, distinct): the texts are cut into words once, later passes see distinct words only."""

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        task, count, size = TaskContext.get().partitionId() << 32, 0, 0
        ids, sizes, flat, place = [], [], [], {}
        pack = zstandard.ZstdCompressor(level=1)

        def row() -> pd.DataFrame:
            words = list(place)
            codes = np.fromiter(map(xxhash.xxh3_64_intdigest, words), np.uint64, len(words))
            _, first, number = np.unique(codes, return_index=True, return_inverse=True)  # words of one code are one word
            every = number.astype("<u4")[np.concatenate(flat)] if flat else np.zeros(0, "<u4")
            return pd.DataFrame({"chunk": [task + count], "ids": [np.array(ids, "<i8").tobytes()], "sizes": [np.array(sizes, "<i8").tobytes()], "words": [pack.compress(b" ".join([words[k] for k in first]))], "flat": [pack.compress(every.tobytes())], "distinct": [len(first)]})

        for f in frames:
            for doc, text in zip(f[id_col], f[text_col], strict=True):
                raw = text.encode("utf-8", "surrogatepass")
                own = raw.lower().split()
                ids.append(NO_ID if pd.isna(doc) else int(doc))
                sizes.append(len(own))
                if own:
                    flat.append(np.fromiter((place.setdefault(w, len(place)) for w in own), np.int64, len(own)))
                size += len(raw)
                if size >= CHUNK_BYTES:
                    yield row()
                    count, size = count + 1, 0
                    ids, sizes, flat, place = [], [], [], {}
        if ids:
            yield row()

    base = id_text(docs, id_col, text_col)
    return stage(base.mapInPandas(run, "chunk long, ids binary, sizes binary, words binary, flat binary, distinct long"), "words")


def load_pieces(path: str) -> list[bytes]:
    with open(path, "rb") as f:
        return [base64.b64decode(x.split()[0]) for x in f if x.strip()]


class Lattice:
    """Marginal log probability of byte strings under unigram pieces.

    The pieces are a trie; a node that goes on has a row with a place for each next byte.
    """

    def __init__(self, pieces: list[bytes], logs: np.ndarray):
        kids: list[dict[int, int]] = [{}]
        value: list[float] = [-math.inf]
        for p, v in zip(pieces, logs.tolist(), strict=True):
            at = 0
            for c in p:
                if (to := kids[at].get(c)) is None:
                    to = kids[at][c] = len(kids)
                    kids.append({})
                    value.append(-math.inf)
                at = to
            value[at] = v
        inner = [i for i, k in enumerate(kids) if k]
        self.row = np.full(len(kids), -1, np.int32)  # row of the table, for nodes that go on
        self.row[inner] = np.arange(len(inner))
        self.table = np.zeros((len(inner), 256), np.int32)  # no piece goes back to the root, so 0 is no node
        for r, i in enumerate(inner):
            self.table[r, list(kids[i])] = list(kids[i].values())
        self.value = np.array(value)

    def forward(self, s: bytes) -> float:
        """One string, a step at a time: for very long ones."""
        alpha = [-math.inf] * (len(s) + 1)
        alpha[0] = 0.0
        for i in range(len(s)):
            a, node, j = alpha[i], 0, i
            while a > -math.inf and j < len(s) and (r := self.row[node]) >= 0 and (node := self.table[r, s[j]]):
                j += 1
                if (v := self.value[node]) > -math.inf:
                    new, old = a + v, alpha[j]
                    alpha[j] = new if old == -math.inf else max(old, new) + math.log1p(math.exp(-abs(old - new)))
        return float(alpha[len(s)])

    def each(self, strings: list[bytes]) -> np.ndarray:
        """All strings, the recursion of all of them a byte at a time."""
        sizes = np.array([len(s) for s in strings], np.int64)
        out = np.empty(len(strings))
        low = 0
        for high in (12, 24, LONG_WORD):
            pick = np.flatnonzero((sizes > low) & (sizes <= high))
            for k in range(0, len(pick), STRINGS_AT_ONCE):
                part = pick[k : k + STRINGS_AT_ONCE]
                part = part[np.argsort(-sizes[part], kind="stable")]
                out[part] = self._some([strings[i] for i in part], sizes[part])
            low = high
        for i in np.flatnonzero((sizes == 0) | (sizes > LONG_WORD)):
            out[i] = self.forward(strings[i])
        return out

    def _some(self, strings: list[bytes], sizes: np.ndarray) -> np.ndarray:
        """Strings ordered by falling length."""
        width = int(sizes[0])
        raw = np.frombuffer(b"".join(s.ljust(width, b"\0") for s in strings), np.uint8).reshape(len(strings), width).T.copy()
        alpha = np.full((width + 1, len(strings)), -np.inf)
        alpha[0] = 0.0
        longer = np.searchsorted(-sizes, -np.arange(width + 1), side="left")  # how many strings have more than so many bytes
        for i in range(width):
            who = np.flatnonzero(alpha[i, : longer[i]] > -np.inf)
            node, j = np.zeros(len(who), np.int32), i
            while len(who) and j < width:
                more = np.searchsorted(who, longer[j])
                who, row = who[:more], self.row[node[:more]]
                node = np.where(row >= 0, self.table[row, raw[j, who]], 0)
                on = np.flatnonzero(node)
                who, node, j = who[on], node[on], j + 1
                v = self.value[node]
                ends = np.flatnonzero(v > -np.inf)
                at = who[ends]
                alpha[j, at] = np.logaddexp(alpha[j, at], alpha[i, at] + v[ends])
        return alpha[sizes, np.arange(len(strings))]


class _Lattices(dict):
    """One lattice for a worker and set of scores."""

    def get(self, path: str, logs: np.ndarray) -> Lattice:
        key = (path, hash(logs.tobytes()))
        if key not in self:
            self.clear()
            self[key] = Lattice(load_pieces(path), logs)
        return self[key]


_lattices = _Lattices()


def known_of(answers: dict[int, bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Training count of each word of a chunk, and whether the word is the chunk's own."""
    x = np.concatenate([np.frombuffer(answers[p], "<i8") for p in sorted(answers)]) if answers else np.zeros(0, np.int64)
    return np.where(x < 0, -1 - x, x), x < 0


def count_pieces(chunks: DataFrame, path: str, pattern: str) -> np.ndarray:
    """How often each piece is in the usual segmentation of the distinct training words."""
    size = len(load_pieces(path))

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        import tiktoken

        pieces = load_pieces(path)
        lib = tiktoken.Encoding("own", pat_str=pattern, mergeable_ranks={p: i for i, p in enumerate(pieces)}, special_tokens={})
        total = np.zeros(size, np.int64)
        for c, answers in each(frames, words_of):
            known, mine = known_of(answers)
            texts = [" " + c.words[k].decode("utf-8", "replace") for k in np.flatnonzero(mine & (known > 0))]
            for k in range(0, len(texts), 4096):
                total += np.bincount(np.array([i for t in texts[k : k + 4096] for i in lib.encode_ordinary(t)], np.int64), minlength=size)
        have = np.flatnonzero(total)
        yield pd.DataFrame({"piece": have, "n": total[have]})

    out = np.zeros(size, np.int64)
    for r in chunks.mapInPandas(run, "piece long, n long").groupBy("piece").agg(F.sum("n").alias("n")).collect():  # at most the vocabulary
        out[r["piece"]] = r["n"]
    return out


def score(docs: DataFrame, pieces_path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score of every document."""
    chunks = write_words(docs, id_col, text_col)
    n = ranges_for((chunks.agg(F.sum("distinct")).first()[0] or 0) * 12)

    def ask(c: Words, _: dict) -> tuple:
        return c.codes, [np.bincount(c.flat, weights=np.repeat(~is_held_out(c.ids), c.sizes), minlength=len(c.codes))]

    def sums(codes: list[np.ndarray], columns: list[list[np.ndarray]]) -> list[np.ndarray]:
        order, group, starts = together(codes)
        totals = np.add.reduceat(np.concatenate([x[0] for x in columns])[order].astype(np.int64), starts)
        out = np.empty(len(order), np.int64)
        out[order] = totals[group]
        # the sign marks, for one chunk only, that the word is this chunk's to count as distinct
        first = np.zeros(len(order), bool)
        first[order[starts]] = True
        return apart(np.where(first, -1 - out, out), codes)

    counted = stage(exchange(chunks, ask, sums, ["<u4"], n, words_of), "counts")
    release(docs.sparkSession)

    def tally(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            distinct = tokens = 0
            for answers in f["answers"]:
                for a in answers:
                    x = np.frombuffer(a["answer"], "<i8")
                    own = -1 - x[x < 0]
                    distinct, tokens = distinct + int((own > 0).sum()), tokens + int(own.sum())
            yield pd.DataFrame({"distinct": [distinct], "tokens": [tokens]})

    def ends(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            yield pd.DataFrame({"n": [sum(int((~is_held_out(np.frombuffer(x, "<i8"))).sum()) for x in f["ids"])]})

    got = counted.mapInPandas(tally, "distinct long, tokens long").agg(F.sum("distinct"), F.sum("tokens")).first()
    trained = chunks.select("ids").mapInPandas(ends, "n long").agg(F.sum("n")).first()[0] or 0
    distinct, tokens = (got[0] or 0) + (trained > 0), (got[1] or 0) + trained
    counts = count_pieces(answered(chunks, counted), pieces_path, pattern)
    release(docs.sparkSession)
    floor = 1.0 / (np.arange(len(counts)) + 50.0)  # the vocabulary's order: earlier pieces were more frequent when it was made
    logs = np.log((counts + floor) / (counts.sum() + floor.sum()))
    base_bottom = math.log10(tokens + (distinct + 1))
    end = (trained + 1) / (tokens + 2)

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        log10e, words_total = math.log10(math.e), max(1, tokens - trained)
        lattice = _lattices.get(pieces_path, logs)
        for c, answers in each(frames, words_of):
            known, _ = known_of(answers)
            log_spelled = lattice.each([b" " + w for w in c.words])
            share = words_total / (words_total + distinct) if tokens > trained else 0.0
            with np.errstate(divide="ignore"):
                mixed = np.log10(1 - end) + np.log10(share * known / words_total + (1 - share) * np.exp(log_spelled))
            tiny = ~np.isfinite(mixed)  # spelled beyond the smallest double
            mixed[tiny] = math.log10(1 - end) + math.log10(1 - share) + log_spelled[tiny] * log10e
            base = np.log10(known + 1.0) - base_bottom
            doc = np.repeat(np.arange(len(c.sizes)), c.sizes)
            per = lambda values: np.bincount(doc, weights=values[c.flat], minlength=len(c.sizes))
            yield pd.DataFrame({id_col: pd.Series(c.ids, dtype="Int64").mask(c.ids == NO_ID), "held_out": is_held_out(c.ids), "n_tokens": c.sizes + 1, "n_known": per((known > 0).astype(float)).astype(np.int64) + int(trained > 0), "train_tokens": tokens,
                                "base_score": per(base) + (math.log10(trained + 1) - base_bottom), "score": per(mixed) + math.log10(end)})

    return answered(chunks, counted).mapInPandas(run, f"{id_col} long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double")
