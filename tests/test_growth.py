"""An index that grows by batches equals one that is built at once."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from keyset.collection import KeySetIndex
from keyset.config import IndexParams
from keyset.operators import index as ix
from keyset.operators import levels
from keyset.operators.growth import ingest
from keyset.operators.levels import build, run_table

P = IndexParams(df_max=3, f_very=10_000, window=4, docs_per_peer=20)
TEXTS = "doc_id long, text string"


def texts(n=80, seed=5):
    rng = np.random.default_rng(seed)
    return [(i, " ".join(f"t{x}" for x in rng.zipf(1.4, 25) % 40)) for i in range(n)]


def rows(df):
    return sorted(map(tuple, df.collect()))


def same(lv, other):
    for name in ("keys", "vocab", "arr", "doc_keys"):
        a, b = getattr(lv, name), getattr(other, name)
        assert rows(a) == rows(b.select(*a.columns)), name


def peers(spark, docs):
    return spark.createDataFrame([(i, t, i // 20) for i, t in docs], TEXTS + ", peer_id int")


@pytest.mark.parametrize("wide", [levels.WIDE_AT_MOST, -1])
def test_batches_equal_a_rebuild(spark, monkeypatch, wide):
    """Two runs of different thresholds at once; with few broad pairs and with many."""
    docs = texts(60)
    runs = run_table(spark, [(0, 100, 3, 10_000), (1, 100, 6, 10_000)])
    monkeypatch.setattr(levels, "WIDE_AT_MOST", wide)
    lv, flips = build(spark.createDataFrame(docs[:20], TEXTS), runs, P), []
    for i in (20, 40):
        before = {(r["run"], r["key"]): r["df"] for r in lv.keys.collect()}
        grown = ingest(lv, peers(spark, docs[i : i + 20]))
        lv = grown.levels
        cut = {0: 3, 1: 6}
        want = {(r["run"], r["key"], before.get((r["run"], r["key"]), 0), r["df"]) for r in lv.keys.collect() if r["df"] > cut[r["run"]] >= before.get((r["run"], r["key"]), 0)}
        got = rows(grown.flips.select("run", "key", "before", "df"))
        assert set(got) == want and len(got) == len(want)
        flips.append(sum(1 for r in got if r[2] > 0))
    assert all(flips) and lv.keys.where("size = 3").count() > 20
    same(lv, build(spark.createDataFrame(docs, TEXTS), runs, P))


def test_edges_of_a_batch(spark):
    docs = texts(40)
    one = run_table(spark, [(0, 100, 3, 10_000)])
    lv = build(spark.createDataFrame(docs, TEXTS), one, P)
    again = ingest(lv, spark.createDataFrame([*docs[:7], (None, "t1 t2 t3")], TEXTS))
    same(again.levels, lv)
    assert again.flips.count() == 0
    blank = ingest(lv, spark.createDataFrame([(900, None), (901, "")], TEXTS)).levels
    assert rows(blank.keys) == rows(lv.keys) and blank.arr.where("peer_id = 2").count() == 2
    same(ingest(build(spark.createDataFrame([], TEXTS), one, P), peers(spark, docs)).levels, lv)
    long = [(902, " ".join(f"t{i % 40}" for i in range(60_000)))]
    same(ingest(lv, spark.createDataFrame([(*long[0], 45)], TEXTS + ", peer_id int")).levels, build(spark.createDataFrame([*docs, (902, long[0][1])], TEXTS), one, P.but(n_peers=100)))
    with pytest.raises(ValueError):
        ingest(build(spark.createDataFrame(docs, TEXTS), one, P.but(s_max=None)), peers(spark, docs))


def test_dropped_terms_stay_dropped(spark):
    """The first build's very frequent terms are gone from later batches; others stay however often they come."""
    docs = texts(60)
    few = run_table(spark, [(0, 100, 3, 60)])
    lv = build(spark.createDataFrame(docs[:30], TEXTS), few, P)
    gone = {r["term"] for r in lv.very.collect()}
    assert gone
    lv = ingest(lv, spark.createDataFrame([(i, t, i // 20) for i, t in docs[30:]], TEXTS + ", peer_id int")).levels
    left = [(i, " ".join(w for w in t.split() if w not in gone)) for i, t in docs]
    same(lv, build(spark.createDataFrame(left, TEXTS), run_table(spark, [(0, 100, 3, 10_000)]), P))


def test_growing_index_of_a_user(spark, tmp_path):
    docs = texts(50)
    p = P.but(docs_per_peer=1_000)
    own = KeySetIndex.build(spark.createDataFrame(docs[:30], TEXTS), p)
    own.save(str(tmp_path))
    more = KeySetIndex.load(spark, str(tmp_path)).add(spark.createDataFrame(docs[30:], TEXTS))
    whole = KeySetIndex.build(spark.createDataFrame(docs, TEXTS), p)
    assert rows(more.levels.keys) == rows(whole.levels.keys)
    assert rows(more.search("t1 t2 t5", k=10)) == rows(whole.search("t1 t2 t5", k=10))
    assert {r["peer_id"] for r in more.levels.arr.select("peer_id").collect()} == {0, 1}
    assert ix.stored(more.levels).agg(F.sum("n")).first()[0] == ix.stored(whole.levels).agg(F.sum("n")).first()[0]
