"""Registered queries have the settings that their SQL states, at any size of the collection."""

import duckdb
import pytest

from keyset.plans import common, registry

WORDS = "ash bay cod dew elm fig gum hay ivy jay".split()


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    """80 documents, whose ids begin at 700: in SQL an id, and not its rank, tells the peer."""
    d = tmp_path_factory.mktemp("small")
    docs = [(700 + i, " ".join(WORDS[(i * k + k // 3) % (3 + i % 8)] for k in range(1, 30))) for i in range(80)]
    duckdb.sql(f"copy (select * from (values {', '.join(map(str, docs))}) v(doc_id, text)) to '{d}/documents.parquet'")
    return str(d)


@pytest.mark.parametrize("name", ["b1_term_index", "c5_key_counts", "c6_list_lengths", "c15_broad_share", "g1_local_level", "g2_inserted", "c12_postings_per_document"])
def test_settings_are_those_of_the_sql(spark, folder, name):
    common.forget()
    run, sql = registry.ALL[name]
    got = [tuple(r) for r in run(spark, folder).collect()]
    db = duckdb.connect()
    db.execute(f"create view documents as select * from '{folder}/documents.parquet'")
    assert sorted(got, key=repr) == sorted(db.execute(sql).fetchall(), key=repr)


def test_df_max_from_rare_makes_no_pairs(spark, folder, monkeypatch):
    from keyset.operators import levels

    common.forget()
    monkeypatch.setattr(levels, "expanded", None)
    run, sql = registry.ALL["k18_df_max_from_rare"]
    db = duckdb.connect()
    db.execute(f"create view documents as select * from '{folder}/documents.parquet'")
    assert [tuple(r) for r in run(spark, folder).collect()] == db.execute(sql).fetchall()
