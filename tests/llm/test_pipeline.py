"""The pipeline's stages on rows with nulls, repeats and shared ids, and against brute force on the given tables."""

import numpy as np
import pytest

import corpus_pipeline
from keyset.llm.words import KEY, row_keys

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, score long"


def good(i):
    rng = np.random.default_rng(i)
    return " ".join(f"word{x}" for x in rng.integers(0, 3_000, 90))


def rows_of(texts):
    return [(i, t, "en", "src0", None if t is None else len(t), 7) for i, t in texts]


def test_row_keys(spark):
    docs = spark.createDataFrame(rows_of([(1, "a"), (2, "b"), (2, "c"), (2, "c"), (None, "a"), (None, None), (5, None)]), SCHEMA)
    keys = {(r["doc_id"], r["text"]): r[KEY] for r in row_keys(docs).collect()}
    assert keys[1, "a"] == 1 and keys[5, None] == 5 and len(set(keys.values())) == 6
    assert all(keys[k] >= 1 << 62 for k in ((2, "b"), (2, "c"), (None, "a"), (None, None)))


def test_near_duplicates_stage(spark):
    a, b, c = good(1), good(2), good(3)
    docs = spark.createDataFrame(rows_of([(1, a), (2, a + " end"), (3, b), (3, c), (3, c), (4, c), (None, good(4)), (None, good(4)), (None, b), (9, ""), (10, None), (11, "")]), SCHEMA)
    out = corpus_pipeline.near_duplicates(spark, docs, "")
    assert out.columns == docs.columns
    got = sorted(((r["doc_id"], r["text"]) for r in out.collect()), key=str)
    # b and c stay once each, whichever of the equal rows it is; empty texts are copies of nothing
    assert sorted(t or "" for _, t in got) == sorted([a, b, c, good(4), "", "", ""])
    assert (1, a) in got and (4, c) in got
    assert corpus_pipeline.near_duplicates(spark, docs.limit(0), "").count() == 0


def test_repeated_passages_stage(spark):
    shared = "x" * 20 + " a passage that is longer than fifty bytes ends here " + "y" * 10
    texts = [(1, "first " + shared), (2, "second " + shared + " tail"), (2, "other " + shared), (None, shared), (3, None), (4, "é" * 30), (5, "a" + "é" * 30)]
    docs = spark.createDataFrame(rows_of(texts), SCHEMA)
    got = {(r["doc_id"], r["text"], r["n_chars"]) for r in corpus_pipeline.repeated_passages(spark, docs, "").collect()}
    assert {(1, "first " + shared, 6 + len(shared)), (3, None, None), (None, "", 0), (4, "é" * 30, 30), (5, "a", 1)} <= got
    assert {t for i, t, _ in got if i == 2} == {"second tail", "other"}
    assert len(got) == len(texts)


@pytest.mark.parametrize("given", [True, False])
def test_quality_stage_keeps_clean_rows_without_ids(spark, tmp_path, given):
    text = "The reader of part {0} went home and slept well after a long day of work in the green field {0}.\nNothing else happened to the reader {0} then, as all was quiet."
    fine = [(i, text.format(i)) for i in range(60)] + [(None, text.format("none")), (3, text.format("again"))]
    junk = [(100 + i, " ".join(f"W{k * i}ORD!!" for k in range(40))) for i in range(1, 40)] + [(None, "W1!! W2!! W3!! W4!! W5!! W6!!"), (990, None)]
    docs = spark.createDataFrame(rows_of(fine + junk), SCHEMA)
    labels = [(i, 1, 0) for i in range(40)] + [(100 + i, 0, 0) for i in range(1, 30)] if given else []
    spark.createDataFrame(labels, "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    got = [(r["doc_id"], r["text"]) for r in corpus_pipeline.quality_classifier(spark, docs, str(tmp_path)).collect()]
    assert sorted(got, key=str) == sorted(fine, key=str)


def test_whole_pipeline(spark, tmp_path):
    text = "The reader of part {0} went home and slept well after a long day in the field {1}.\nNothing else happened to reader {0} then, and {2} people were away for the night."
    rng = np.random.default_rng(3)
    docs = rows_of([(i, text.format(*rng.integers(0, 10**9, 3)) + " " + good(i)) for i in range(40)])
    spark.createDataFrame(docs, SCHEMA).write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(1, 1, 0)], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    rows = corpus_pipeline.run(spark, str(tmp_path)).collect()
    assert {r["doc_id"] for r in rows} == set(range(40))
    by_doc = {}
    for r in rows:
        by_doc.setdefault(r["doc_id"], []).append((r["start"], r["length"], r["doc_tokens"]))
    for pieces in by_doc.values():
        at = 0
        for start, length, total in sorted(pieces):
            assert start == at
            at += length
        assert at == total
