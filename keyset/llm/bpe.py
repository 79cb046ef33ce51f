"""Byte-level BPE: encoding and decoding by recursive DuckDB queries inside each partition.

A batch of documents is cut into words by the published pattern; the distinct words that the
worker has not met yet become token-position rows, each with the token that follows it.  One
recursive query joins them with the merge table, contracts in every word the leftmost pair of
least rank, and goes on until no word has a pair left.  Decoding joins token-position rows with the vocabulary and
aggregates the bytes in order.

Defined cases: null or empty text has no tokens; repeated rows give repeated results; words
over ``LONG_WORD`` bytes, whose contraction needs quadratically many rows, are merged with a
heap, with the same result.
"""

from __future__ import annotations

import base64
import hashlib
import heapq
from collections.abc import Iterator

import duckdb
import numpy as np
import pandas as pd
import regex
from pyspark.sql import DataFrame

from keyset.llm.words import Memo, id_text

LONG_WORD = 512
#: Words a recursive query takes at once; bounds the rows that DuckDB holds.
WORDS_AT_ONCE = 10_000

# A row of ``state`` is a token at position p of word w, with the position and the token that follow it.
# Words without a pair in ``merges`` make no more rows; a word's result is its rows of its last step.
CONTRACT = """
with recursive state as (
    select w, p, t, following, follower, 0 as step from start
    union all
    select s.w, s.p, cast(if(s.p = b.at, b.merged, s.t) as integer), if(s.p = b.at, b.then_at, s.following),
           cast(if(s.p = b.at, b.then_token, if(s.following = b.at, b.merged, s.follower)) as integer), s.step + 1
    from (select c.w, c.own & 4294967295 as at, c.own >> 32 as merged, c.gone, r.following as then_at, r.follower as then_token
          from (select x.w, min((cast(m.merged as bigint) << 32) | x.p) as own, arg_min(x.following, (cast(m.merged as bigint) << 32) | x.p) as gone
                from state x join merges m on m.pair = (cast(x.t as bigint) << 32) | x.follower group by x.w) c
          join state r on r.w = c.w and r.p = c.gone) b
    join state s on s.w = b.w and s.p <> b.gone
)
select s.w, s.p, s.t from state s join (select w, max(step) as last from state group by w) l on s.w = l.w and s.step = l.last
"""
IDS = f"select w, list(t order by p) from ({CONTRACT}) group by w"
#: Contraction and decoding in one query: ids as decimal text, their number, the bytes.
BOTH = f"""
select d.w, string_agg(cast(d.t as varchar), ',' order by d.p), count(*), string_agg(hex(v.bytes), '' order by d.p)
from ({CONTRACT}) d join vocab v on v.id = d.t group by d.w
"""

RESTORE = """
select r.s, string_agg(hex(v.bytes), '' order by r.p) as code
from pieces r join vocab v on v.id = r.id group by r.s order by r.s
"""


class Codec:
    """Encoder and decoder over one rank file (lines of base64 bytes and rank)."""

    def __init__(self, ranks_path: str, pattern: str):
        with open(ranks_path, "rb") as f:
            self.ranks = {base64.b64decode(a): int(b) for a, b in (x.split() for x in f if x.strip())}
        self.pattern = regex.compile(pattern)
        self.single = np.array([self.ranks[bytes([b])] for b in range(256)], np.int32)
        pairs = [((l << 32) | r, m) for token, m in self.ranks.items() for i in range(1, len(token))
                 if (l := self.ranks.get(token[:i])) is not None and (r := self.ranks.get(token[i:])) is not None]
        self.con = duckdb.connect(config={"threads": 1, "memory_limit": "300MB", "temp_directory": ""})
        self._table("merges", pd.DataFrame(pairs, columns=["pair", "merged"]).astype({"pair": "int64", "merged": "int32"}))
        self._table("vocab", pd.DataFrame({"id": np.array(list(self.ranks.values()), np.int32), "bytes": list(self.ranks)}))
        self.memo = Memo(self._encode_new)

    def _table(self, name: str, frame: pd.DataFrame) -> None:
        self.con.register("incoming", frame)
        self.con.execute(f"create or replace table {name} as select * from incoming")
        self.con.unregister("incoming")

    def _rows(self, name: str, query: str, frame: pd.DataFrame) -> list[tuple]:
        self.con.register(name, frame)
        out = self.con.execute(query).fetchall()
        self.con.unregister(name)
        return out

    def rows(self, words: list[bytes]) -> pd.DataFrame:
        """Token-position rows of words: a row for each byte, but one for a word that is a token, and ids for a very long one."""
        first = [np.array([r], np.int32) if (r := self.ranks.get(w)) is not None else self.single[np.frombuffer(w, np.uint8)] if len(w) <= LONG_WORD else np.array(self.heap_merge(w), np.int32) for w in words]
        sizes, t = np.array([len(x) for x in first], np.int64), np.concatenate(first) if first else np.zeros(0, np.int32)
        place = (np.arange(len(t)) - np.repeat(np.cumsum(sizes) - sizes, sizes)).astype(np.int32)
        over = np.repeat(np.array([len(w) > LONG_WORD for w in words], bool), sizes)
        over[(np.cumsum(sizes) - 1)[sizes > 0]] = True  # nothing follows the last token of a word
        following, follower = np.where(over, np.int32(-1), place + np.int32(1)), np.where(over, np.int32(-1), np.append(t[1:], np.int32(-1))[: len(t)])
        return pd.DataFrame({"w": np.repeat(np.arange(len(words), dtype=np.int32), sizes), "p": place, "t": t, "following": following.astype(np.int32), "follower": follower.astype(np.int32)})

    def contract(self, words: list[bytes]) -> list[list[int]]:
        """Token ids of each word, by the recursive query."""
        out: list = [[] for _ in words]
        for k in range(0, len(words), WORDS_AT_ONCE):
            for w, ids in self._rows("start", IDS, self.rows(words[k : k + WORDS_AT_ONCE])):
                out[k + w] = ids
        return out

    def heap_merge(self, word: bytes) -> list[int]:
        """The same contraction for one very long word in n log n steps."""
        n, toks = len(word), [bytes([b]) for b in word]
        nxt, prv, alive = list(range(1, n + 1)), list(range(-1, n - 1)), [True] * n
        heap = [(r, i, toks[i], toks[i + 1]) for i in range(n - 1) if (r := self.ranks.get(toks[i] + toks[i + 1])) is not None]
        heapq.heapify(heap)
        while heap:
            _, i, a, b = heapq.heappop(heap)
            if not alive[i] or toks[i] != a or (j := nxt[i]) >= n or toks[j] != b:
                continue
            toks[i], alive[j], nxt[i] = a + b, False, nxt[j]
            if nxt[i] < n:
                prv[nxt[i]] = i
            for x in (prv[i], i):
                if x >= 0 and nxt[x] < n and (r := self.ranks.get(toks[x] + toks[nxt[x]])) is not None:
                    heapq.heappush(heap, (r, x, toks[x], toks[nxt[x]]))
        return [self.ranks[toks[i]] for i in range(n) if alive[i]]

    def decode(self, sequences: list[list[int]]) -> list[bytes]:
        """The bytes of each id sequence, by ordered aggregation."""
        sizes = np.array([len(s) for s in sequences], np.int64)
        flat = np.fromiter((i for s in sequences for i in s), np.int32, int(sizes.sum()))
        rows = pd.DataFrame({"s": np.repeat(np.arange(len(sequences), dtype=np.int32), sizes), "p": np.arange(len(flat), dtype=np.int32), "id": flat})
        out = [b""] * len(sequences)
        for s, code in self._rows("pieces", RESTORE, rows):
            out[s] = bytes.fromhex(code)
        return out

    def _encode_new(self, words: list[str]) -> Iterator[tuple[str, int, bytes]]:
        for k in range(0, len(words), WORDS_AT_ONCE):
            part = [w.encode() for w in words[k : k + WORDS_AT_ONCE]]
            got = {w: (ids, n, bytes.fromhex(code)) for w, ids, n, code in self._rows("start", BOTH, self.rows(part))}
            yield from (got[i] for i in range(len(part)))

    def texts(self, texts: list[str]) -> Iterator[tuple[list[str], list[int], list[bytes]]]:
        """For each text: per word the ids as decimal text, their number and the decoded bytes."""
        cut = [self.pattern.findall(t) for t in texts]
        self.memo.load(w for words in cut for w in words)
        for words in cut:
            got = [self.memo[w] for w in words]
            yield [g[0] for g in got], [g[1] for g in got], [g[2] for g in got]


def batches(texts: list[str], most: int = 2_000_000) -> Iterator[slice]:
    """Slices of about ``most`` characters; a longer text stands alone."""
    lo, total = 0, 0
    for i, t in enumerate(texts):
        if total and total + len(t) > most:
            yield slice(lo, i)
            lo, total = i, 0
        total += len(t)
    if lo < len(texts):
        yield slice(lo, len(texts))


_codecs: dict[tuple[str, str], Codec] = {}


def codec(ranks_path: str, pattern: str) -> Codec:
    """One codec per worker process and vocabulary."""
    key = (ranks_path, pattern)
    if key not in _codecs:
        _codecs[key] = Codec(ranks_path, pattern)
    return _codecs[key]


def encode(docs: DataFrame, ranks_path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, ids array<int>) of every whole text."""

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        own = codec(ranks_path, pattern)
        for f in frames:
            texts = f[text_col].tolist()
            for s in batches(texts):
                ids = [[int(x) for part in parts for x in part.split(",")] for parts, _, _ in own.texts(texts[s])]
                yield pd.DataFrame({id_col: f[id_col].iloc[s].to_numpy(), "ids": ids})

    return id_text(docs, id_col, text_col).mapInPandas(run, f"{id_col} long, ids array<int>")


def decode(encoded: DataFrame, ranks_path: str, pattern: str, id_col: str = "doc_id") -> DataFrame:
    """(id, bytes binary) of every id sequence."""

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        own = codec(ranks_path, pattern)
        for f in frames:
            for k in range(0, len(f), 256):
                part = f.iloc[k : k + 256]
                yield pd.DataFrame({id_col: part[id_col].to_numpy(), "bytes": own.decode([[] if s is None else list(s) for s in part["ids"]])})

    return encoded.select(id_col, "ids").mapInPandas(run, f"{id_col} long, bytes binary")


def digest(docs: DataFrame, ranks_path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Token count and digests of ids and of the decoded bytes, in one pass over the texts."""

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        own = codec(ranks_path, pattern)
        for f in frames:
            texts = f[text_col].tolist()
            for s in batches(texts):
                rows = [(sum(n), hashlib.sha256(",".join(ids).encode()).hexdigest(), hashlib.sha256(b"".join(data)).hexdigest()) for ids, n, data in own.texts(texts[s])]
                out = pd.DataFrame(rows, columns=["n_tokens", "ids_sha256", "decoded_sha256"])
                out.insert(0, id_col, f[id_col].iloc[s].to_numpy())
                yield out

    return id_text(docs, id_col, text_col).mapInPandas(run, f"{id_col} long, n_tokens long, ids_sha256 string, decoded_sha256 string")
