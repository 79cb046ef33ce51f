"""Measures of the whole index are counted without names and documents of keys, with the results of SQL."""

import hashlib
import math

import duckdb
import numpy as np
import pyarrow as pa
import pytest

from keyset.functions.md5 import heads
from keyset.operators import counts
from keyset.plans import common, registry

WORDS = "ash bay cod dew elm fig gum hay ivy jay kea lam".split()
QUERIES = ["c12_postings_per_document", "c15_broad_share", "c3_ratio_to_term_index", "c4_is_ratio", "c5_key_counts", "c6_list_lengths", "g1_local_level", "g5_local_knowledge",
           "k6_subsumption", "w03_stored_per_peer", "w04_inserted_per_peer", "w05_is_ratio_by_size"]


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    """300 documents, of which peers own ranges."""
    d = tmp_path_factory.mktemp("counted")
    docs = [(i * 4, " ".join(WORDS[(i * k + k // 3) % (3 + i % 10)] + (str(i % 4) if i % 3 else "") for k in range(1, 30))) for i in range(300)]
    duckdb.sql(f"copy (select * from (values {', '.join(map(str, docs))}) v(doc_id, text)) to '{d}/documents.parquet'")
    return str(d)


@pytest.fixture(scope="module", autouse=True)
def anew():
    common.forget()
    yield
    common.forget()


@pytest.mark.parametrize(("name", "built"), [(n, False) for n in QUERIES] + [(n, True) for n in ("g1_local_level", "g5_local_knowledge", "k6_subsumption")])
def test_counts_are_those_of_the_sql(spark, folder, monkeypatch, name, built):
    """Counted in small batches with no index of the whole collection, or from an index where broad terms are too many to be sent."""
    if built:
        if name == "g1_local_level":
            common.forget()
        monkeypatch.setattr(counts, "TERMS_AT_MOST", 0)
    else:
        monkeypatch.setattr(counts, "TOKENS_AT_ONCE", 500)
        monkeypatch.setattr(counts, "ROWS_AT_ONCE", 300)
        monkeypatch.setattr(common, "levels", None)
        monkeypatch.setattr(common, "words", None)
    run, sql = registry.ALL[name]
    db = duckdb.connect()
    db.execute(f"create view documents as select * from '{folder}/documents.parquet'")
    order = lambda rows: sorted(map(tuple, rows), key=repr)
    got, want = order(run(spark, folder).collect()), order(db.execute(sql).fetchall())
    assert got and len(got) == len(want)
    for x, y in zip(got, want, strict=True):
        assert all(a == b or (isinstance(a, float) and math.isclose(a, b, rel_tol=1e-9)) for a, b in zip(x, y, strict=True))


def test_owners_are_those_of_the_sql(spark, folder, monkeypatch):
    """From an index where terms are too many to be sent, too; else no index is built."""
    db = duckdb.connect()
    db.execute(f"create view documents as select * from '{folder}/documents.parquet'")
    run, sql = registry.ALL["c1_stored_by_owner"]
    want = sorted(db.execute(sql).fetchall())
    common.forget()
    with monkeypatch.context() as m:
        m.setattr(counts, "TERMS_AT_MOST", 0)
        assert sorted(map(tuple, run(spark, folder).collect())) == want
    common.forget()
    monkeypatch.setattr(common, "build", None)
    assert sorted(map(tuple, run(spark, folder).collect())) == want


def test_heads_of_hashes():
    words = ["", "a", "a b", "x" * 55, "é" * 20] + [f"{i} {i * i}" for i in range(20_000)]
    for given in (words, ["y" * 56, *words[:9]]):
        assert heads(pa.array(given)).tolist() == [int(hashlib.md5(w.encode()).hexdigest()[:8], 16) for w in given]


def test_numbers_survive_their_compressed_form():
    for x in (np.zeros(0, np.int64), np.array([0]), np.array([3, 3, 255, 256, 1 << 61])):
        assert (counts.unsqueeze_sorted(counts.squeeze_sorted(x)) == x).all() and (counts.unsqueeze(counts.squeeze(x)) == x).all()


def test_chosen_codes_are_found():
    x = np.unique(np.random.default_rng(1).integers(0, 1 << 40, 5_000))
    chosen = counts.Chosen(x[::2].copy())
    assert (chosen.among(x) == (np.arange(len(x)) % 2 == 0)).all() and not counts.Chosen(x[:0]).among(x).any()
