"""Queries whose output names no documents count keys by blocks or parts, with the results of SQL and without an index of the whole collection."""

import duckdb
import pytest

from keyset.functions import text
from keyset.operators import blocks, counts, levels
from keyset.plans import common, methods, registry, workloads

WORDS = "ash bay cod dew elm fig gum hay ivy jay kea lam".split()


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    """300 documents, of which peers own ranges; one is empty, one long, one of two rows, some have several sentences and paragraphs, and one has no id."""
    d = tmp_path_factory.mktemp("counted")
    docs = [(i * 4, " ".join(WORDS[(i * k + k // 3) % (3 + i % 10)] + (str(i % 4) if i % 3 else "") + (". " if k % 7 == 6 else "\n" if k % 11 == 5 else "") for k in range(1, 20 + i % 30))) for i in range(300)]
    docs += [(5, ""), (16, "lam0 ash1 bay2 gum"), (9, " ".join(WORDS[k * k % 12] + str(k % 5) for k in range(600))), ("null", "ash bay cod")]
    duckdb.sql(f"copy (select * from (values {', '.join(f'({i}, {chr(39)}{t}{chr(39)})' for i, t in docs)}) v(doc_id, text)) to '{d}/documents.parquet'")
    return str(d)


@pytest.fixture(autouse=True)
def anew():
    common.forget()
    yield
    common.forget()


def check(spark, folder, name):
    run, sql = registry.ALL[name]
    db = duckdb.connect()
    db.execute(f"create view documents as select * from '{folder}/documents.parquet' where doc_id is not null")
    got, want = sorted(map(tuple, run(spark, folder).collect())), sorted(db.execute(sql).fetchall())
    assert got and got == want


@pytest.mark.parametrize("built", [False, True])
def test_inserted_postings_are_counted(spark, folder, monkeypatch, built):
    if built:
        monkeypatch.setattr(counts, "TERMS_AT_MOST", 0)
    else:
        monkeypatch.setattr(common, "levels", None)
        monkeypatch.setattr(common, "build", None)
    check(spark, folder, "g2_inserted")


@pytest.mark.parametrize("at_once", [blocks.PAIRS_AT_ONCE, 50])
def test_pairs_of_whole_documents_are_counted_by_blocks(spark, folder, monkeypatch, at_once):
    """No pair is shuffled; two rows of one id are one document."""
    monkeypatch.setattr(blocks, "PAIRS_AT_ONCE", at_once)
    monkeypatch.setattr(methods, "term_numbers", None)
    check(spark, folder, "k3d_document")


@pytest.mark.parametrize("window", [2, 7, 40])
def test_pairs_of_longer_documents_are_counted_too(spark, folder, window):
    """Blocks hold documents inside a window, and distinct pairs of the longer ones."""
    p = common.P.but(window=window, s_max=2)
    docs = text.arrays(spark.read.parquet(f"{folder}/documents.parquet").where("doc_id is not null"))
    want = dict(levels.build(docs.where("doc_id <> 16"), levels.run_table(spark, common.runs_for("one", p)), p).keys.where("size = 2").groupBy("df").count().collect())
    assert dict(blocks.pair_frequencies(docs.where("doc_id <> 16"), p, window).collect()) == want


def test_pairs_of_a_window_over_documents_are_counted_by_blocks(spark, folder, monkeypatch):
    """No index is built."""
    with monkeypatch.context() as m:
        m.setattr(workloads, "build", None)
        check(spark, folder, "k3e_window_over_documents")


@pytest.mark.parametrize("built", [False, True])
def test_pair_occurrences_are_counted_where_pairs_are_named(spark, folder, tmp_path, monkeypatch, built):
    """Places in a document of two rows are in no order, so it is left out."""
    duckdb.sql(f"copy (select * from '{folder}/documents.parquet' where doc_id <> 16 or doc_id is null) to '{tmp_path}/documents.parquet'")
    if built:
        monkeypatch.setattr(counts, "TERMS_AT_MOST", 0)
    else:
        monkeypatch.setattr(workloads, "levels", None)
        monkeypatch.setattr(counts, "TOKENS_AT_ONCE", 500)
        monkeypatch.setattr(counts, "ROWS_AT_ONCE", 300)
    check(spark, str(tmp_path), "k4_pair_occurrences")
