"""Quality classifier from weak labels.

Two questions are asked of every document: is it junk, and is it toxic.  For each there are
overlapping heuristic labellers, which may abstain; people's labels, where there are any, are
one more labeller.  Expectation-maximisation over the counts of vote patterns of all
documents estimates how each labeller votes for either class.  The posterior of a pattern
then labels documents, and a hashed linear scorer learns them.  The scorer decides.

Only the labellers' word lists and the scorer's weights are fitted on a sample: at most
SAMPLE labelled documents (those of smallest hashed id), or documents where no label names
one.  Vote patterns are counted over all documents; their number is bounded by the labellers.

Defined cases: a null or empty text gets no votes and no features and is rejected as junk;
without labels the posteriors of the heuristics alone train the scorer, there is no word list
and nothing is toxic; repeated rows are kept or rejected alike; extra columns pass through.
"""

from __future__ import annotations

import re
import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keyset.llm.words import KEY, id_text, row_keys, trim
from keyset.shared import stage

SAMPLE, DIMS = 6_000, 1 << 20
#: A feature enters the scorer if so many documents of the sample have it and it tells the classes apart.
LEAST_DOCS, LEAST_Z = 4, 5.0
#: ASCII bytes that are neither letters nor digits, and a word's end with two of them.
MARKS = bytes(b for b in range(128) if not chr(b).isalnum())
ENDS = re.compile(rb"[" + re.escape(bytes(b for b in MARKS if not bytes([b]).isspace())) + rb"]{2}(?![^ \t\n\r\x0b\x0c])")


def slot(kind: str, value: bytes) -> int:
    return zlib.crc32(kind.encode() + value) & (DIMS - 1)


WORD, PREFIX = zlib.crc32(b"w"), zlib.crc32(b"p")


def stems(word: bytes) -> tuple[int, ...]:
    """Hashed features of a word: itself and its beginnings."""
    own = word.lower().strip(MARKS)
    if not own:
        return ()
    if own.isascii():
        starts = [own[:k] for k in (3, 4, 5) if len(own) > k]
    else:
        s = own.decode("utf-8", "replace")
        own, starts = s.encode(), [s[:k].encode() for k in (3, 4, 5) if len(s) > k]
    return tuple(dict.fromkeys([zlib.crc32(own, WORD) & (DIMS - 1), *[zlib.crc32(x, PREFIX) & (DIMS - 1) for x in starts]]))


def shapes(text: str, raw: bytes, words: list[bytes], distinct: int) -> tuple[float, ...]:
    """Shares that heuristics look at: marks at word ends, capitals, table bars, repetition, repeated lines."""
    n = len(words)
    if not n:
        return (0.0,) * 5
    letters = np.frombuffer(raw, np.uint8)
    lower, upper = int(((letters >= 97) & (letters <= 122)).sum()), int(((letters >= 65) & (letters <= 90)).sum())
    marks = sum(1 for _ in ENDS.finditer(raw))
    lines = [x for x in text.split("\n") if x.strip()]
    return marks / n, upper / max(1, lower + upper), words.count(b"|") / n, 1 - distinct / n, 1 - len(set(lines)) / max(1, len(lines))


def junk_votes(s: tuple[float, ...], n: int) -> tuple[int, ...]:
    """Votes of the heuristics: 1 junk, 2 fine, 0 abstain."""
    marks, upper, bars, again, lines = s
    if not n:
        return (1, 0, 0, 0, 0)
    return (1 if marks > 0.25 else 2, (1 if upper > 0.5 else 2) if n >= 5 else 0, 1 if bars > 0.08 else 2,
            (1 if again > 0.5 + 0.12 * np.log10(max(1.0, n / 100)) else 2 if again < 0.4 else 0) if n >= 30 else 0, (1 if lines > 0.3 else 2) if n >= 30 else 0)


VOTES = np.array([slot("v", f"{i}:{v}".encode()) for i in range(5) for v in range(3)])


def shape_slots(s: tuple[float, ...], n: int) -> list[int]:
    return [slot("s", f"{i}:{int(v * 12)}".encode()) for i, v in enumerate(s)] + [slot("v", f"{i}:{v}".encode()) for i, v in enumerate(junk_votes(s, n))]


def posterior(patterns: np.ndarray, counts: np.ndarray, start: np.ndarray, rounds: int = 60) -> np.ndarray:
    """P(first class) of each vote pattern (votes 0, 1, 2), by expectation-maximisation."""
    p = start.astype(np.float64)
    if not len(patterns):
        return p
    for _ in range(rounds):
        share = min(max(float((p * counts).sum() / counts.sum()), 1e-4), 1 - 1e-4)
        logs = np.tile(np.log([share, 1 - share]), (len(patterns), 1))
        for k in range(patterns.shape[1]):
            said = patterns[:, k] > 0  # an abstention says nothing
            for c, weight in enumerate((p * counts, (1 - p) * counts)):
                votes = np.array([weight[patterns[:, k] == v].sum() for v in (1, 2)]) + 0.1
                logs[said, c] += np.log(votes / votes.sum())[patterns[said, k] - 1]
        p = 1 / (1 + np.exp(np.clip(logs[:, 1] - logs[:, 0], -500, 500)))
    return p


def first_guess(patterns: np.ndarray, strong: int) -> np.ndarray:
    """Where EM starts: class one if any labeller says so, unless the strong one says otherwise."""
    p = np.where((patterns == 1).any(axis=1), 0.98, 0.02)
    return np.where(patterns[:, strong] == 1, 0.95, np.where(patterns[:, strong] == 2, np.minimum(p, 0.3), p))


def tell_apart(indices: np.ndarray, sizes: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Features that enough documents have and that the classes have unequally often."""
    doc = np.repeat(np.arange(len(sizes)), sizes)
    has, yes = np.bincount(indices, minlength=DIMS), np.bincount(indices, weights=y[doc], minlength=DIMS)
    share = min(max(float(y.mean()), 1e-3), 1 - 1e-3)
    z = (yes - has * share) / np.sqrt(np.maximum(has, 1) * share * (1 - share))
    return np.flatnonzero((has >= LEAST_DOCS) & (np.abs(z) >= LEAST_Z))


def fit(indices: np.ndarray, sizes: np.ndarray, y: np.ndarray, use: np.ndarray, rounds: int = 300) -> dict[int, float]:
    """Weights of a logistic scorer over the features ``use``; key -1 has the constant."""
    place = np.full(DIMS, -1)
    place[use] = np.arange(len(use))
    doc = np.repeat(np.arange(len(sizes)), sizes)
    ok = place[indices] >= 0
    col, doc = place[indices][ok], doc[ok]
    w, g, b, gb = np.zeros(len(use)), np.full(len(use), 1e-8), 0.0, 1e-8
    balance = np.where(y > 0.5, min(10.0, 0.5 / max(float(y.mean()), 1e-3)), 0.5 / max(1 - float(y.mean()), 1e-3))
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(b + np.bincount(doc, weights=w[col], minlength=len(sizes)), -30, 30)))
        error = (p - y) * balance
        grad = np.bincount(col, weights=error[doc], minlength=len(use)) / len(sizes) + 1e-5 * w
        g += grad * grad
        w -= 0.3 * grad / np.sqrt(g)
        gb += float(error.mean()) ** 2
        b -= 0.3 * float(error.mean()) / gb**0.5
    return {-1: float(b)} | {int(k): float(v) for k, v in zip(use, w, strict=True) if v}


def word_lists(indices: np.ndarray, sizes: np.ndarray, y: np.ndarray) -> list[frozenset[int]]:
    """Three lists for labellers: features nearly only toxic documents have, from cautious to bold."""
    if not len(sizes) or not y.sum():
        return [frozenset()] * 3
    doc = np.repeat(np.arange(len(sizes)), sizes)
    has, yes = np.bincount(indices, minlength=DIMS), np.bincount(indices, weights=y[doc], minlength=DIMS)
    share = max(float(y.mean()), 1e-3)
    z = (yes - has * share) / np.sqrt(np.maximum(has, 1) * share * (1 - share))
    return [frozenset(np.flatnonzero((has >= few) & (yes >= pure * has) & (z >= LEAST_Z)).tolist()) for few, pure in ((12, 0.97), (6, 0.9), (4, 0.75))]


def features(text: str) -> tuple[list[int], tuple[float, ...], int]:
    words = (raw := text.encode("utf-8", "surrogatepass")).split()
    distinct = set(words)
    s = shapes(text, raw, words, len(distinct))
    return list({i for w in distinct for i in stems(w)} | set(shape_slots(s, len(words)))), s, len(words)


class Judge:
    """Votes of the labellers, and the features of a document that the scorer may use."""

    def __init__(self, lists: list[frozenset[int]], use: frozenset[int] = frozenset()):
        self.lists, self.use = lists, use
        self.listed = frozenset().union(*lists)
        self.any = use | self.listed
        self.idle: set[bytes] = set()  # words that add nothing: most
        self.memo: dict[bytes, tuple] = {}  # the others

    def word(self, w: bytes) -> tuple | None:
        """What a word adds: which lists have it (None: none has), and its features in use; None for most words."""
        own = stems(w)
        if self.any.isdisjoint(own):
            if len(self.idle) > 300_000:
                self.idle.clear()
            self.idle.add(w)
            return None
        if len(self.memo) > 300_000:
            self.memo.clear()
        flags = None if self.listed.isdisjoint(own) else tuple(not x.isdisjoint(own) for x in self.lists)
        got = self.memo[w] = flags, tuple([i for i in own if i in self.use])
        return got

    def forget(self) -> None:
        self.idle.clear()
        self.memo.clear()

    def look(self, text: str) -> tuple[str, str, bytes]:
        """Votes on junk, votes on toxic, features in use (shapes always are)."""
        words = (raw := text.encode("utf-8", "surrogatepass")).split()
        distinct, n = set(words), len(words)
        s = shapes(text, raw, words, len(distinct))
        hits, slots, memo = [0] * len(self.lists), set(shape_slots(s, n)), self.memo
        for w in distinct - self.idle:
            got = memo[w] if w in memo else self.word(w)
            if got:
                slots.update(got[1])
                if got[0]:
                    hits = [h + f for h, f in zip(hits, got[0], strict=True)]
        toxic = "".join("1" if h >= 2 else "0" if h or not x else "2" for h, x in zip(hits, self.lists, strict=True))
        return "".join(map(str, junk_votes(s, n))), toxic, np.array(sorted(slots), "<i4").tobytes() if n else b""


def _with_labels(docs: DataFrame, labels: DataFrame | None, id_col: str) -> DataFrame:
    if labels is None:
        return docs.withColumn("junk_label", F.lit(0)).withColumn("toxic_label", F.lit(0))
    own = labels.groupBy(F.col("doc_id").cast("long").alias(id_col)).agg(F.max(F.when(F.col("quality") == 0, 1).when(F.col("quality") == 1, 2).otherwise(0)).alias("junk_label"), F.max(F.when(F.col("toxic") == 1, 1).when(F.col("toxic") == 0, 2).otherwise(0)).alias("toxic_label"))
    return docs.join(own, id_col, "left").fillna(0, ["junk_label", "toxic_label"])


def _counts(votes: DataFrame, labels: DataFrame | None, id_col: str) -> list[tuple]:
    """(votes on junk, votes on toxic, number) of all documents, people's labels the last vote of each."""
    own = _with_labels(votes.select(id_col, "junk", "toxic"), labels, id_col)
    return [tuple(r) for r in own.groupBy(F.concat("junk", F.col("junk_label").cast("string")), F.concat("toxic", F.col("toxic_label").cast("string"))).count().collect()]


def _least(ids: DataFrame) -> list[int]:
    """The SAMPLE ids of smallest hash."""
    return [r[0] for r in ids.orderBy(F.xxhash64("i"), "i").limit(SAMPLE).collect()]


def _marginal(rows: list[tuple], k: int, strong: int, number: int = 2) -> dict[str, float]:
    """Posterior of each vote pattern on question k."""
    seen: dict[str, int] = {}
    for r in rows:
        seen[r[k]] = seen.get(r[k], 0) + r[number]
    if not seen:
        return {}
    patterns = np.array([[int(c) for c in x] for x in seen])
    return dict(zip(seen, posterior(patterns, np.array(list(seen.values()), float), first_guess(patterns, strong)).tolist(), strict=True))


def classify(docs: DataFrame, labels: DataFrame | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, p_good, p_toxic, kept) of every document."""
    base = id_text(docs, id_col, text_col).toDF(id_col, "text")
    named = None if labels is None else labels.select(F.col("doc_id").cast("long").alias("i")).where("i is not null").distinct()
    ids = [] if named is None else _least(named)
    by_people = bool(ids)
    if not by_people:  # nobody labelled anything: the sample is of documents, its labels are posteriors alone
        ids = _least(base.select(F.col(id_col).cast("long").alias("i")).where("i is not null").distinct())
    wanted = base.sparkSession.createDataFrame([(i,) for i in ids], f"{id_col} long")

    def pick(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            rows = [features(t) for t in f["text"]]
            yield pd.DataFrame({id_col: f[id_col], "slots": [np.array(r[0], "<i4").tobytes() for r in rows], "junk": ["".join(map(str, junk_votes(r[1], r[2]))) for r in rows]})

    # at most SAMPLE ids are broadcast; ids that many rows share give no more than SAMPLE rows either
    picked = base.join(F.broadcast(wanted), id_col).mapInPandas(pick, f"{id_col} long, slots binary, junk string")
    own = _with_labels(picked, labels.join(F.broadcast(wanted.withColumnRenamed(id_col, "doc_id")), "doc_id") if by_people else None, id_col)
    sample = own.dropDuplicates(["slots"]).orderBy(F.xxhash64(id_col), id_col, F.xxhash64("slots")).limit(SAMPLE).toPandas().sort_values(id_col, ignore_index=True)
    if by_people and not len(sample):
        return classify(docs, None, id_col, text_col)  # no label names a document
    lists, flat, sizes, slots, use = [frozenset()] * 3, np.zeros(0, np.int64), np.zeros(0, np.int64), [], [np.zeros(0, np.int64)] * 2
    if len(sample):
        slots = [np.frombuffer(x, "<i4") for x in sample["slots"]]
        flat, sizes = np.concatenate(slots).astype(np.int64), np.array([len(x) for x in slots])
        if by_people:
            lists = word_lists(flat, sizes, (sample["toxic_label"] == 1).to_numpy(float))
            use = [tell_apart(flat, sizes, (sample[c] == 1).to_numpy(float)) for c in ("junk_label", "toxic_label")]
        else:  # the sample's own posteriors choose features; the votes themselves always are some
            guess = _marginal([(v + "0", n) for v, n in sample["junk"].value_counts().items()], 0, strong=5, number=1)
            use[0] = np.union1d(tell_apart(flat, sizes, (sample["junk"].map(lambda v: guess[v + "0"]) >= 0.5).to_numpy(float)), np.intersect1d(flat, VOTES))
    wanted_slots = frozenset(np.concatenate(use).tolist())

    def vote(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        judge = Judge(lists, wanted_slots)
        for f in frames:
            yield pd.DataFrame([(i, *judge.look(t)) for i, t in zip(f[id_col], f["text"], strict=True)], columns=[id_col, "junk", "toxic", "slots"])
        judge.forget()
        trim()

    # one pass over the texts: votes and the few features that scorers can use are written
    votes = stage(base.mapInPandas(vote, f"{id_col} long, junk string, toxic string, slots binary"), "votes")
    rows = _counts(votes, labels, id_col)
    junk, toxic = _marginal(rows, 0, strong=5), _marginal(rows, 1, strong=3)
    weights = {-1: -30.0}, {-1: -30.0}  # without a text there is nothing to score
    if len(slots):
        y_junk = np.array([junk.get(v + str(g), 0.0) for v, g in zip(sample["junk"], sample["junk_label"], strict=True)])
        weights = fit(flat, sizes, y_junk, use[0]), weights[1]
    if by_people and len(slots):
        hits = [[sum(1 for i in own.tolist() if i in x) for x in lists] for own in slots]
        said = ["".join("1" if h >= 2 else "0" if h or not x else "2" for h, x in zip(row, lists, strict=True)) for row in hits]
        y_toxic = np.array([toxic.get(v + str(g), 1.0 if g == 1 else 0.0) for v, g in zip(said, sample["toxic_label"], strict=True)])
        weights = weights[0], fit(flat, sizes, y_toxic, use[1])

    def score(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            logits = [[30.0, -30.0] if not x else [w.get(-1, 0.0) + sum(w.get(i, 0.0) for i in np.frombuffer(x, "<i4").tolist()) for w in weights] for x in f["slots"]]
            p = 1 / (1 + np.exp(-np.clip(np.array(logits, float).reshape(len(f), 2), -30, 30)))
            yield pd.DataFrame({id_col: f[id_col], "p_good": 1 - p[:, 0], "p_toxic": p[:, 1], "kept": (p[:, 0] < 0.5) & (p[:, 1] < 0.5)})

    return votes.select(id_col, "slots").mapInPandas(score, f"{id_col} long, p_good double, p_toxic double, kept boolean")


def keep_good(docs: DataFrame, labels: DataFrame | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The documents that are kept, with all their columns.

    Rows are decided one by one, also those without an id (which no label can name) or with an id
    that several texts share (whose labels then speak of all of them).
    """
    keyed = row_keys(docs, id_col, text_col)
    # labels name ids; keys that are not ids pick up the labels of theirs
    if labels is not None:
        other = keyed.where(F.col(KEY) != F.col(id_col)).select(F.col(id_col).cast("long").alias("doc_id"), KEY).distinct()
        more = labels.join(other, labels["doc_id"].cast("long") == other["doc_id"]).select(F.col(KEY).alias("doc_id"), "quality", "toxic")
        labels = labels.select(F.col("doc_id").cast("long").alias("doc_id"), "quality", "toxic").unionByName(more)
    kept = classify(keyed, labels, KEY, text_col).where("kept").select(KEY).distinct()
    return keyed.join(kept, KEY, "left_semi").select(*docs.columns)
