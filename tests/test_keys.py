"""The hand-made collection of FIXTURES.md and the printed constants."""

from itertools import combinations

import pytest
from pyspark.sql import functions as F

from keyset.config import IndexParams
from keyset.functions import zipf
from keyset.functions.stem import stem_word
from keyset.operators import index as ix
from keyset.operators.levels import build, run_table

DOCS = [(1, "a b c d"), (2, "a b c e"), (3, "a b x c"), (4, "a y b c"), (5, "b a c z"), (6, "a q q b"), (7, "c")]
# df_max, window: broad keys, stored, inserted by two peers, notifications
ROWS = [(2, 3, "a 6, b 6, c 6, a b 5, a c 3, b c 5, a b c 3", 20, 32, 6), (3, 3, "a 6, b 6, c 6, a b 5, b c 5", 24, 37, 10), (2, 2, "a 6, b 6, c 6, a b 4, b c 3", 17, 25, 3),
        (2, 4, "a 6, b 6, c 6, a b 6, a c 5, b c 5, a b c 5", 20, 34, 3), (7, 3, "", 24, 24, 0)]


def made(spark, df_max, window, docs=DOCS, s_max=3):
    p = IndexParams(df_max=df_max, window=window, s_max=s_max, f_very=1000, docs_per_peer=4)
    return build(spark.createDataFrame(docs, "doc_id long, text string"), run_table(spark, [(0, 100, df_max, 1000)]), p)


def brute(docs, df_max, window, s_max=3):
    occurs = {}
    for d, t in docs:
        terms = (t or "").split()
        for i in range(len(terms)):
            for s in range(1, s_max + 1):
                for c in combinations(sorted(set(terms[i : i + window])), s):
                    occurs.setdefault(c, set()).add(d)
    broad = {k for k, v in occurs.items() if len(v) > df_max}
    return {" ".join(k): len(v) for k, v in occurs.items() if len(k) == 1 or all(tuple(c) in broad for c in combinations(k, len(k) - 1))}


@pytest.mark.parametrize("row", ROWS)
def test_hand_made_collection(spark, row):
    df_max, window, broad, stored, inserted, messages = row
    lv = made(spark, df_max, window)
    got = {r["key"]: r["df"] for r in lv.keys.collect()}
    assert got == brute(DOCS, df_max, window)
    assert {k: n for k, n in got.items() if n > df_max} == {x.rsplit(" ", 1)[0]: int(x.rsplit(" ", 1)[1]) for x in broad.split(", ") if x}
    assert ix.stored(lv).agg(F.sum("n")).first()[0] == stored
    assert ix.inserted(lv).agg(F.sum("n")).first()[0] == inserted
    assert ix.notifications(lv).count() == messages
    assert {r["key"]: r["df"] for r in ix.merged(lv).collect()} == got


def test_edges_and_auto_level(spark):
    docs = [(1, None), (2, ""), (3, "x"), (4, "a b c a"), (5, "a b c a"), (6, "d a b c e"), (7, "a b c d")]
    lv = made(spark, 1, 4, docs, s_max=None)
    assert {r["key"]: r["df"] for r in lv.keys.collect()} == brute(docs, 1, 4, 6)
    with pytest.raises(ValueError):
        IndexParams(df_max=0)


def test_lattice_pruned_equals_full(spark):
    lv = made(spark, 3, 3)
    q = spark.createDataFrame([(1, ["a", "c", "d"]), (2, ["nothing"]), (3, ["a", "b", "c", "a"])], "query_id long, terms array<string>")
    pruned, full = (sorted(map(tuple, ix.lattice(q, lv, prune=p).select("query_id", "key").collect())) for p in (True, False))
    assert pruned == full
    assert [k for i, k in pruned if i == 1] == ["a", "a c", "c", "d"]


def test_printed_constants(spark):
    one = spark.range(1)
    v = one.select(zipf.p_frequent(1e3, 1e5, 1.5), zipf.p_frequent(1e3, 1e5, 0.9), zipf.index_ratio(2, 20, 0.8), zipf.index_ratio(3, 20, 0.25757)).first()
    assert [round(v[0], 4), round(v[1], 5), round(v[2], 2), round(v[3], 3)] == [0.8018, 0.25757, 12.16, 11.345]
    t = one.select((zipf.monthly(F.lit(1e9), "term") / zipf.monthly(F.lit(1e9), "key")), (zipf.monthly(F.lit(653546.0), "term") / zipf.monthly(F.lit(653546.0), "key"))).first()
    assert round(t[0]) == 42 and round(t[1]) == 20


def test_stems():
    assert [stem_word(w) for w in ("caresses", "ponies", "relational", "hopping", "agreed", "happy", "adjustment", "controll")] == ["caress", "poni", "relat", "hop", "agre", "happi", "adjust", "control"]
