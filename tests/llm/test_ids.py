"""Ids beyond what a float holds, in a batch with a null id; results of operators that run Python."""

import pytest
from pyspark.sql import functions as F

from twotier.llm import html, mixing, near_dups, packing, suffix_dedup, vector_scan

BIG = 2**60 + 1


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame([(BIG, "one two three four five six"), (None, "one two three four five six"), (7, "")], "doc_id long, text string").coalesce(1)


def ids(rows):
    return sorted((r[0] for r in rows.collect()), key=lambda x: (x is None, x))


def test_near_duplicates(docs):
    found = near_dups.near_duplicates(docs)
    assert ids(found.select("doc_id")) == [7, BIG, None]
    assert {r["component_id"] for r in found.where("n_shingles > 0").collect()} == {BIG}


def test_repeated_spans(docs):
    assert ids(suffix_dedup.digest(docs).select("doc_id")) == [7, BIG, None]


def test_packing(docs):
    assert ids(packing.pack_documents(docs).select("doc_id").distinct()) == [7, BIG, None]


def test_pages(docs):
    pages = docs.select(F.col("doc_id").alias("page_id"), F.lit("http://h/").alias("url"), F.concat(F.lit("<p>"), "text").alias("html"))
    assert ids(html.extract(pages).select("page_id")) == [7, BIG, None]


def test_vectors_without_id_answer(spark):
    rows = [(0, [1.0, 0.0]), (None, [1.0, 0.0]), (5, [1.0, 0.0]), (6, [0.5, 0.0])]
    found = vector_scan.top_k(spark.createDataFrame(rows, "vec_id long, embedding array<float>"), F.col("vec_id") % 100 == 0)
    assert sorted((r["rank"], r["vec_id"], r["score"]) for r in found.collect()) == [(1, 5, 1 << 20), (2, None, 1 << 20), (3, 6, 1 << 19)]


def test_equal_rows_are_mixed_together(spark):
    rows = [(1, "same words here", "a")] * 6 + [(i, f"other {i} words", "a") for i in range(10, 30)] + [(i, "b words", "b") for i in range(40, 50)]
    table = spark.createDataFrame(rows, "doc_id long, text string, source string")
    plan = mixing.measured(table)
    found = mixing.mix(plan, mixing.thresholds(plan, mixing.source_targets(plan))).collect()
    assert len({r["copies"] for r in found if r["doc_id"] == 1}) == 1 and all(r["copies"] <= 3 for r in found)
