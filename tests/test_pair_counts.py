"""Pairs that are counted inside tasks against a plan that makes every pair a row."""

import pytest
from pyspark.sql import functions as F

from twotier.operators import graph, pairs


@pytest.mark.parametrize("key", ["int", "bigint", "wide", "negative"])
def test_pairs_are_counted_without_shuffling_them(spark, key, monkeypatch):
    kind = key if key in ("int", "bigint") else "bigint"
    shift = {"wide": 1 << 40, "negative": -150}.get(key, 0)
    rows = spark.range(9000).select((F.pmod(F.xxhash64("id"), F.lit(97)) * F.pmod(F.hash("id"), F.lit(3))).alias("query"), (F.pmod(F.xxhash64(F.col("id") + 7), F.lit(300)) + shift).cast(kind).alias("record")).distinct()
    rows = rows.unionByName(spark.createDataFrame([(None, 3), (1, None)], f"query long, record {kind}"))
    monkeypatch.setattr(graph, "PAIR_BLOCK", 40)  # most queries are dealt into parts
    monkeypatch.setattr(pairs, "SLICE", 500)
    want = {tuple(r) for r in graph.pairs_within(rows, "query", "record").groupBy("src", "dst").agg(F.count(F.lit(1)).alias("w")).where("w >= 3").collect()}
    found = graph.co_access_graph(rows, 3)
    assert found.dtypes == [("src", kind), ("dst", kind), ("w", "bigint")]
    got = [tuple(r) for r in found.collect()]
    assert len(got) == len(set(got)) and set(got) == want and len(want) > 1000


def test_members_are_shuffled_and_pairs_are_not(spark):
    rows = spark.range(2000 * 60).select(F.expr("id div 60").alias("query"), F.pmod(F.xxhash64("id"), F.lit(50_000)).alias("record")).distinct()
    friends = graph.co_access_graph(rows, 4)  # 3,540,000 pairs
    written = lambda: spark.sparkContext._jsc.sc().statusStore().executorSummary("driver").totalShuffleWrite()
    before = written()
    friends.count()
    assert written() - before < 14_000_000  # 30 MB with every pair as a row


def test_no_rows_have_no_pairs(spark):
    assert graph.co_access_graph(spark.createDataFrame([(1, 2)], "query long, record long")).count() == 0
    assert graph.co_access_graph(spark.createDataFrame([], "query long, record long")).count() == 0
