"""Queries that look a query set up make the keys that it can find, and no others."""

import math

import duckdb
import pytest

from keyset.operators import levels
from keyset.plans import common, registry

WORDS = "ash bay cod dew elm fig gum hay ivy jay kea lam".split()


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    """120 documents of which peers own ranges, and turns of two to five of their words."""
    d = tmp_path_factory.mktemp("asked")
    docs = [(i * 9, " ".join(WORDS[(i * k + k // 3) % (3 + i % 10)] for k in range(1, 30))) for i in range(120)]
    turns = [(i, 1, "user", " ".join(WORDS[(i + j * j) % 12] for j in range(2 + i % 4))) for i in range(40)]
    for name, rows, cols in (("documents", docs, "doc_id, text"), ("conversations", turns, "conv_id, turn, role, text")):
        duckdb.sql(f"copy (select * from (values {', '.join(map(str, rows))}) v({cols})) to '{d}/{name}.parquet'")
    return str(d)


def agrees(spark, folder, name):
    run, sql = registry.ALL[name]
    db = duckdb.connect()
    for t in ("documents", "conversations"):
        db.execute(f"create view {t} as select * from '{folder}/{t}.parquet'")
    order = lambda rows: sorted(map(tuple, rows), key=repr)
    got, want = order(run(spark, folder).collect()), order(db.execute(sql).fetchall())
    assert got and len(got) == len(want)
    for x, y in zip(got, want, strict=True):
        assert all(a == b or (isinstance(a, float) and math.isclose(a, b, rel_tol=1e-9)) for a, b in zip(x, y, strict=True))


@pytest.mark.parametrize("at_most", [levels.WIDE_AT_MOST, 0])
def test_only_asked_pairs_are_made(spark, folder, monkeypatch, at_most):
    """Whether the asked pairs are sent to the workers or joined, the results are those of SQL; no pair is made that no query has."""
    common.forget()
    monkeypatch.setattr(levels, "WIDE_AT_MOST", at_most)
    made = []
    build = levels.build
    monkeypatch.setattr(common, "build", lambda *a, **b: made.append(build(*a, **b)) or made[-1])
    agrees(spark, folder, "c10_overlap")
    asked = {tuple(sorted((x, y))) for q in common.queries_for(spark, folder).collect() for x in q["terms"] for y in q["terms"] if x != y}
    pairs = {tuple(r["key"].split()) for lv in made for r in lv.keys.where("size = 2").collect()}
    assert pairs and pairs <= asked


@pytest.fixture(scope="module")
def guarded():
    """From an empty memory on, only indexes of single terms or of asked keys can be built."""
    common.forget()
    with pytest.MonkeyPatch.context() as m:
        build = common.build

        def small(docs, runs, p, *a, **b):
            assert p.s_max == 1 or b.get("asked") is not None
            return build(docs, runs, p, *a, **b)

        m.setattr(common, "build", small)
        yield


@pytest.mark.parametrize("name", ["b2_term_retrieval", "c14_hits", "c7_retrieved", "c9_bound_violations", "k14_refine", "r10_ranked_forward", "b3_central_bm25", "w07_retrieved_per_query", "w08_top20_overlap"])
def test_no_whole_index_is_built(spark, folder, guarded, name):
    agrees(spark, folder, name)


def test_thresholds_share_an_index(spark, folder, guarded, monkeypatch):
    """Runs that differ in df_max alone are answered from the keys of the least, and stored postings are counted."""
    made = []
    monkeypatch.setattr(levels, "build", None)
    build = common.build
    monkeypatch.setattr(common, "build", lambda docs, runs, *a, **b: made.append(runs.count()) or build(docs, runs, *a, **b))
    agrees(spark, folder, "w15_threshold_tradeoff")
    agrees(spark, folder, "w07_retrieved_per_query")
    assert max(made, default=1) <= 6  # 14 runs before, of which two are of the whole collection
