"""Thresholds by stratum: without a certificate only the base rules apply, and a document counts once."""

import pytest

from twotier.llm import quality


def text(i, noise=False):
    return " ".join(f"{'#%&'[j % 3] if noise else 'word'}{(i * 31 + j * 7) % 997}" for j in range(80))


@pytest.fixture(scope="module")
def rows():
    return [(i, text(i), "en", 1) for i in range(500)] + [(1000 + i, text(i, True), "en", 0) for i in range(150)] + [(2000 + i, text(i), "xx", 1) for i in range(30)] + [(3000 + i, text(i, True), "xx", 0) for i in range(30)]


def test_a_stratum_without_a_certificate_takes_base_rules_only(spark, rows):
    table = spark.createDataFrame(rows, "doc_id long, text string, lang string, quality int")
    kept = {r["doc_id"] for r in quality.quality(table, table.select("doc_id", "quality")).where("kept").collect()}
    assert all(d in kept for d, _, lang, good in rows if good or lang == "xx")
    assert not any(d in kept for d, _, lang, good in rows if not good and lang == "en")


def test_repeated_labels_and_rows_count_once(spark, rows):
    few = [r for r in rows if r[2] == "xx"]
    table = spark.createDataFrame(few, "doc_id long, text string, lang string, quality int")
    many, labels = table, table.select("doc_id", "quality")
    for _ in range(4):
        many, labels = many.union(many), labels.union(labels)
    assert quality.calibrate(quality.measured(many), labels).count() == 0


def test_certificates_are_exact():
    from collections import Counter

    assert quality.certify(Counter(), 0.03, 0.05) is None
    assert quality.certify(Counter({-5: 98}), 0.03, 0.05) is None  # 0.97 ** 98 is above 0.05
    assert quality.certify(Counter({-5: 99}), 0.03, 0.05) == 0
    assert quality.certify(Counter({-5: 99, 3: 1}), 0.03, 0.05) == 4  # one error in 100 is too many
