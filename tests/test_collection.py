"""The user's interface, and the two ways of the third level."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from keyset.collection import KeySetIndex
from keyset.config import IndexParams
from keyset.operators import expand, levels
from keyset.operators import index as ix

P = IndexParams(df_max=3, f_very=1_000, window=4, docs_per_peer=1_000)


@pytest.fixture(scope="module")
def docs(spark):
    rng = np.random.default_rng(4)
    rows = [(i, " ".join(f"t{x}" for x in rng.zipf(1.4, 30) % 40), "en", "x") for i in range(60)]
    rows += [(100, None, "en", "x"), (101, "", None, "x"), (None, "t1 t2", "en", "x"), (102, "The running foxes and the houses", "en", "x")]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, key string")


def rows(df):
    return sorted(map(tuple, df.collect()))


def test_both_ways_of_the_third_level_agree(spark, docs, monkeypatch):
    fast = KeySetIndex.build(docs, P).levels
    monkeypatch.setattr(levels, "WIDE_AT_MOST", -1)
    slow = KeySetIndex.build(docs, P).levels
    assert rows(fast.keys) == rows(slow.keys) and fast.keys.where("size = 3").count() > 20
    assert rows(fast.doc_keys) == rows(slow.doc_keys)
    some = fast.keys.where("class = 'minimal'").select("run", "key")
    assert rows(fast.documents_of(some)) == rows(fast.doc_keys.join(some, ["run", "key"], "left_semi").select("run", "size", "key", "doc_id", "peer_id"))


def test_saved_index_answers_alike(spark, docs, tmp_path):
    own = KeySetIndex.build(docs, P)
    own.save(str(tmp_path))
    again = KeySetIndex.load(spark, str(tmp_path))
    queries = spark.createDataFrame([(1, "t1 t2 t3"), (2, "T7"), (3, "nothing"), (4, None), (5, "t1 t1 t39 t12 t5")], "query_id long, text string")
    got = rows(own.search_many(queries, k=5))
    assert got == rows(again.search_many(queries, k=5)) and {r[0] for r in got} >= {1, 2, 5} and not {3, 4} & {r[0] for r in got}
    assert all(r[1] <= 5 for r in got)
    one = rows(own.search("t1 t2 t3", k=5))
    assert one == [r[1:] for r in got if r[0] == 1]
    fewer = rows(own.search_many(queries, k=50, maximal=True))
    assert {r[0:1] + r[2:3] for r in fewer} <= {r[0:1] + r[2:3] for r in rows(own.search_many(queries, k=1_000))}


def test_preparation_is_part_of_the_index(spark, docs):
    own = KeySetIndex.build(docs, P, stop=("en",), stem=True)
    terms = {r["term"] for r in own.levels.vocab.collect()}
    assert "the" not in terms and "and" not in terms and {"fox", "run", "hous"} & terms
    assert [r["doc_id"] for r in own.search("the house of a fox").collect()] == [102]


def test_lists_are_cut_as_asked(spark, docs):
    for by, key in (("bm25", lambda r: (-r["score"], r["doc_id"])), ("tf", lambda r: (-r["tf"], r["doc_id"])), ("doc_id", lambda r: r["doc_id"])):
        own = KeySetIndex.build(docs, P.but(truncate_by=by, s_max=2))
        every = {}
        for r in ix.postings(own.levels, (1, 2)).collect():
            every.setdefault(r["key"], []).append(r)
        kept = {}
        for r in own.lists().collect():
            kept.setdefault(r["key"], []).append(r["doc_id"])
        assert {k: sorted(r["doc_id"] for r in sorted(v, key=key)[:3]) for k, v in every.items()} == {k: sorted(v) for k, v in kept.items()}


def test_empty_collection(spark, docs):
    own = KeySetIndex.build(docs.limit(0), P)
    assert own.levels.keys.count() == 0 and own.search("t1").count() == 0


def test_distinct_rows_of_large_numbers():
    rng = np.random.default_rng(0)
    doc, a, b = rng.integers(0, 5, 300), rng.integers(0, 3, 300) * (1 << 40), rng.integers(0, 3, 300) * (1 << 45)
    want = sorted(set(zip(doc.tolist(), a.tolist(), b.tolist())))
    assert list(zip(*(x.tolist() for x in expand.distinct(doc, [a, b])))) == want
    assert list(zip(*(x.tolist() for x in expand.distinct(doc, [a >> 40, b >> 45])))) == sorted({(d, x >> 40, y >> 45) for d, x, y in want})


def test_pairs_that_travel_without_notifications(spark):
    rows_in = [(i, "a b") for i in range(6)] + [(10 + i, "a x") for i in range(2)] + [(12, "b y"), (13, "a b")]
    p = IndexParams(df_max=3, f_very=1_000, window=3, s_max=2, docs_per_peer=10, n_peers=2)
    own = KeySetIndex.build(spark.createDataFrame(rows_in, "doc_id long, text string"), p)
    lone = {(r["key"], r["doc_id"]) for r in ix.local_level(own.levels).collect()}
    # the second peer has a three times and b twice: neither is broad there, so its pair is missed
    assert lone == {("a b", i) for i in range(6)}
    assert own.levels.documents_of(sizes=(2,)).agg(F.count("doc_id")).first()[0] == 7
