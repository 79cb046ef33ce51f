"""Whole collections: no ids, sizes or folders are left out."""

import re
from itertools import combinations
from math import comb

import pytest
from pyspark.sql import functions as F

from keyset import config
from keyset.config import IndexParams
from keyset.operators.levels import build, run_table
from keyset.plans import common, methods


def words(text):
    return re.findall(r"[a-z0-9]+", text.lower())


def parts_of(text, how, window):
    if how == "block":
        w = words(text)
        return [w[i : i + window] for i in range(0, len(w), window)]
    return [words(x) for x in {"sentence": re.compile(r"[.!?]+").split, "paragraph": re.compile(r"\n+").split, "document": lambda t: [t]}[how](text)]


@pytest.mark.parametrize("name", ["k3a_block", "k3b_sentence", "k3c_paragraph", "k3d_document"])
def test_contexts_read_every_document(spark, tmp_path, monkeypatch, name):
    p = IndexParams(df_max=1, f_very=7, window=3)  # six and seven occurrences are kept: not a quarter of f_very
    docs = [(7, "a b. c a\nd e"), (199, "a c? b"), (200, "a d b e c f"), (4_000, "b c\n\nc b! d a"), (70_000, "e d. a f g"), (70_001, None), (70_002, "h h h h h h h h"), (70_003, "h a")]
    spark.createDataFrame(docs, "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    monkeypatch.setattr(methods, "params_for", lambda *_: p)
    how = name.split("_")[1]
    occ = [(d, i, w) for d, t in docs if t for i, x in enumerate(parts_of(t, how, p.window)) for w in x]
    kept = {w for _, _, w in occ if len({d for d, _, x in occ if x == w}) > 1 and sum(x == w for _, _, x in occ) <= 7}
    found = {}
    for d, i, _ in occ:
        for pair in combinations(sorted({w for e, j, w in occ if (e, j) == (d, i)} & kept), 2):
            found.setdefault(pair, set()).add(d)
    sizes = [len(x) for x in found.values()]
    assert tuple(methods.Q[name][0](spark, str(tmp_path)).first()) == (len(sizes), sum(sizes), max(sizes))


@pytest.mark.parametrize("first, step", [(0, 1), (5_000_000, 7)])
def test_peers_share_every_document(spark, tmp_path, first, step):
    spark.createDataFrame([(first + step * i, f"w{i} w{i % 3}") for i in range(1_000)], "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    # documents, not keys: the three texts that only have very frequent words have no key
    docs = common.levels(spark, str(tmp_path), "sweep").arr.groupBy("run").agg(F.countDistinct("doc_id").alias("docs"), F.countDistinct("peer_id").alias("peers"), F.max("peer_id").alias("last"))
    got = {r["run"]: (r["docs"], r["peers"], r["last"]) for r in docs.collect()}
    assert [got[2 * i] for i in range(7)] == [(35 * n, n, n - 1) for n in common.NS[:-1]] + [(1_000, 28, 27)]
    assert [got[2 * i + 1] for i in range(7)] == [got[2 * i] for i in range(7)]


def test_settings_depend_on_rows_only(spark, tmp_path):
    rows = [(i, "the " * 4 + " ".join(f"w{(i * 7 + k) % 4_000}" for k in range(36))) for i in range(400)]
    for name in ("sf0.1", "other"):
        spark.createDataFrame(rows, "doc_id long, text string").write.parquet(f"{tmp_path}/{name}/documents.parquet")
    got = [sorted(map(tuple, methods.Q["p4_very_frequent"][0](spark, f"{tmp_path}/{name}").collect())) for name in ("sf0.1", "other")]
    assert got == [[("the", 1_600)]] * 2  # of 16,000 occurrences, and 49 are the limit


def test_given_settings_and_growth():
    given = {(200, 78_403): (4, 244, 7), (1_000, 385_538): (8, 1_200, 35), (10_000, 3_948_988): (40, 12_293, 357)}  # counted in the given tables
    assert {k: (p.df_max, p.f_very, p.docs_per_peer) for k in given for p in [config.params_from(*k)]} == given
    for n in (10**6, 10**9, 10**12):
        assert n / config.params_from(n, n).f_very < 322


def test_auto_level_goes_on_to_the_last_broad_key(spark):
    docs = [(i, "a b c d e f g h") for i in range(3)] + [(3, "a b"), (4, None)]
    p = config.IndexParams(df_max=2, window=8, s_max=None, f_very=1000)
    keys = build(spark.createDataFrame(docs, "doc_id long, text string"), run_table(spark, [(0, 100, 2, 1000)]), p).keys
    got = {r["size"]: (r["n"], r["broad"]) for r in keys.groupBy("size").agg(F.count("key").alias("n"), F.sum((F.col("class") == "broad").cast("int")).alias("broad")).collect()}
    assert got == {s: (comb(8, s), comb(8, s)) for s in range(1, 9)}
