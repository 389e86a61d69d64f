"""Stages of the corpus pipeline, each on its predecessor's output."""

from __future__ import annotations

import pytest

pytest.importorskip("joinsample.llm.queries")
corpus_pipeline = pytest.importorskip("corpus_pipeline")

SF001 = "/root/testdata/sf0.001"


def test_stages(spark, tmp_path):
    docs = spark.read.parquet(f"{SF001}/documents.parquet")
    columns, counts = docs.columns, [docs.count()]
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, SF001)
        if name != corpus_pipeline.STAGES[-1][0]:
            assert out.columns == columns
        out.write.parquet(f"{tmp_path}/{name}")
        docs = spark.read.parquet(f"{tmp_path}/{name}")
        counts.append(docs.count())
        if name == "ngram_join":
            kept = {r.doc_id for r in docs.collect()}
            assert len(kept) == docs.count()
    assert counts[0] >= counts[1] > counts[2] > 0 and counts[2] == counts[3]
    assert docs.groupBy("sequence_id").sum("length").where("`sum(length)` > 2048").count() == 0


def odd_documents(spark):
    """Nulls in any column, empty and very long texts, repeated rows, rows without an id, columns of further names."""
    text = "a plain story of the old town and its river, told once more for the children of the house " * 4
    rows = [
        (1, text, "en", "a", len(text), 5, "x"), (1, text, "en", "a", len(text), 5, "x"), (2, text, None, None, None, None, None), (3, None, "en", "b", None, 1, "y"), (4, "", "en", "b", 0, 1, "y"),
        (None, text, "en", "a", len(text), 1, "y"), (None, None, None, None, None, None, None), (5, " \t ", "de", "c", 3, 1, "z"), (6, "one two", "de", "c", 7, 1, "z"), (7, "word " * 60_000, "de", "c", 300_000, 1, "z"),
        (8, "write to anna.b@mail.example.com or +1 (377) 555-0271 about the house by the river", "en", "a", 82, 1, "z"),
    ]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, id long, rep string")


def test_stages_with_odd_rows(spark, tmp_path):
    docs = odd_documents(spark)
    kept = corpus_pipeline.toxicity(spark, docs, SF001)
    assert kept.columns == docs.columns and kept.count() == docs.count()
    alone = corpus_pipeline.near_copies(spark, docs, SF001)
    # of ids 1 and 2, which hold one text, 1 stays, as often as it was there; rows without an id are nobody's copies
    assert alone.columns == docs.columns and sorted(r.doc_id or 0 for r in alone.collect()) == [0, 0, 1, 1, 3, 4, 5, 6, 7, 8]
    hidden = {(r.doc_id, r.rep): r for r in corpus_pipeline.personal_data(spark, docs, SF001).collect()}
    assert "anna.b" not in hidden[8, "z"].text and "555-0271" not in hidden[8, "z"].text and hidden[8, "z"].n_chars == len(hidden[8, "z"].text)
    assert hidden[3, "y"].text is None and hidden[3, "y"].n_chars is None and hidden[4, "y"].text == "" and hidden[7, "z"].n_chars == 300_000
    mixed = corpus_pipeline.mixture(spark, docs, SF001)
    count = {}
    for r in mixed.collect():
        count[r.doc_id] = count.get(r.doc_id, 0) + 1
    assert mixed.columns == docs.columns and not count.keys() & {3, 4, 5} and max(v for k, v in count.items() if k not in (None, 1)) <= 3
    pieces = corpus_pipeline.packing(spark, docs, SF001).collect()
    assert {r.doc_id for r in pieces} == {None, *range(1, 9)} and all(r.length > 0 for r in pieces)
    nothing = docs.limit(0)
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, nothing, SF001).count() == 0
