"""Near duplicates shuffle the texts and bitmaps that are asked for, not those of every document, also where joins are not broadcast."""

import random
import time

import pytest

from twotier.llm import near_dups


@pytest.fixture
def sorted_joins(spark):
    name = "spark.sql.autoBroadcastJoinThreshold"
    old = spark.conf.get(name)
    spark.conf.set(name, "-1")
    yield spark
    spark.conf.set(name, old)


@pytest.fixture
def docs(sorted_joins):
    """600 texts of about 3 kB; 30 of them have a near copy, 10 are rows twice, and rows without an id or a word are there too."""
    rnd = random.Random(11)
    texts = [[f"{rnd.getrandbits(32):08x}" for _ in range(330)] for _ in range(600)]
    rows = [(k, " ".join(words)) for k, words in enumerate(texts)]
    rows += [(1000 + k, " ".join([*words[:-3], "a", "b", "c"])) for k, words in enumerate(texts[:30])]
    rows += rows[100:110] + [(None, "")] * 3 + [(2000, "")] * 2 + [(None, rows[40][1])] * 2
    return sorted_joins.createDataFrame(rows, "doc_id long, text string").repartition(4).localCheckpoint()


def shuffled(spark) -> int:
    sc = spark.sparkContext._jsc.sc()
    time.sleep(0.3)  # figures of executors are brought up to date ten times a second at most
    spark.sparkContext.parallelize([1], 1).count()
    sc.listenerBus().waitUntilEmpty(30_000)
    return sc.statusStore().executorSummary("driver").totalShuffleWrite()


def test_texts_that_stay_are_not_shuffled(sorted_joins, docs):
    kept = near_dups.drop_near_duplicates(docs)
    before = shuffled(sorted_joins)
    found = [r["doc_id"] for r in kept.collect()]
    moved = shuffled(sorted_joins) - before
    assert sorted(d for d in found if d is not None) == [*range(600), 2000] and found.count(None) == 3
    assert moved < 600 * 3000 / 5


def test_keys_and_bitmaps_are_shuffled_once(sorted_joins, docs):
    before = shuffled(sorted_joins)
    found = {r["doc_id"]: r["component_id"] for r in near_dups.near_duplicates(docs).collect()}
    moved = shuffled(sorted_joins) - before
    assert all(found[d] == (d - 1000 if 1000 <= d < 2000 else d) for d in found if d is not None)
    assert moved < 600 * 4200  # 64 keys of two longs, once, and each node's bitmap and signature
