"""Exact copies that share their id, or have none, in both stages of deduplication."""

from collections import Counter

import pytest

from twotier.llm import near_dups, suffix_dedup

LONG = " ".join(f"word{i}" for i in range(60))
OTHER = " ".join(f"term{i * 7}" for i in range(60))


@pytest.fixture(scope="module")
def near(spark):
    # A chain without ids: its ends are linked by the middle only.
    words = [f"item{i}" for i in range(130)]
    chain = [" ".join(words[a : a + 100]) for a in (0, 12, 24)]
    rows = [(1, LONG, "a"), (1, LONG, "b"), (2, LONG, "c"), (None, LONG, "d"), (3, OTHER, "e"), (3, LONG, "f"), (None, "only without an id here now", "g"), (None, "only without an id here now", "h")]
    rows += [(4, chain[0], "i"), (None, chain[1], "j"), (5, chain[2], "k"), (6, "", "l"), (6, "", "m"), (7, "", "n"), (None, " ", "o"), (None, " ", "p")]
    return spark.createDataFrame(rows, "doc_id long, text string, mark string")


def test_near_duplicates_tell_rows_apart(near):
    kept = near_dups.drop_near_duplicates(near)
    assert kept.columns == near.columns
    marks = Counter(r["mark"] for r in kept.collect())
    assert marks.total() == len(marks) == 8
    assert sum(marks[m] for m in "abcdf") == 1 and marks["a"] + marks["b"] == 1
    assert marks["e"] == 1 and marks["g"] + marks["h"] == 1
    assert marks["i"] == 1 and not marks["j"] and not marks["k"]
    assert marks["l"] + marks["m"] == 1 and marks["n"] == marks["o"] == marks["p"] == 1


def test_bridge_without_an_id(near):
    found = {r["doc_id"]: r["component_id"] for r in near_dups.near_duplicates(near.where("mark in ('i', 'j', 'k')")).collect()}
    assert found == {4: 4, None: 4, 5: 4}


def test_later_copies_are_cut(spark):
    rows = [(1, LONG, "a"), (1, LONG, "b"), (None, OTHER, "c"), (None, OTHER, "d"), (None, OTHER, "e"), (2, "short", "f"), (2, "short", "g"), (3, "before " + LONG, "h")]
    table = spark.createDataFrame(rows, "doc_id long, text string, mark string")
    found = {r["mark"]: r["text"] for r in suffix_dedup.cut_repeats(table).collect()}
    assert len(found) == 5 and found["f"] == found["g"] == "short" and found["h"] == "before "
    assert Counter(found.values()) == {LONG: 1, OTHER: 1, "short": 2, "before ": 1}
    empty = [r["mark"] for r in suffix_dedup.cut_repeats(table, least=0).where("text = ''").collect()]
    assert len(empty) == 3
