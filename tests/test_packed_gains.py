"""Gains and scores on a packed graph against the plans that join edges."""

import pytest
from pyspark.sql import functions as F

from twotier.operators import measures, packed
from twotier.operators.objectives import EdgeCut, Fanout


def rows(found):
    return sorted((r["key"], r["cur"], r["best"], round(r["gain"], 5)) for r in found.collect())


def both(monkeypatch, objective, graph, assign):
    fast, plain = objective(), objective()
    monkeypatch.setattr(packed, "SLICE", 1000)
    monkeypatch.setattr(packed, "BLOB", 700)
    found, score = rows(fast.gains(graph, assign)), fast.score(graph, assign)
    assert fast._held
    monkeypatch.setattr(packed, "MOST_KEYS", 0)
    assert plain.packed(graph, assign) is None
    assert found == rows(plain.gains(graph, assign)) and len(found) > 50 and abs(score - plain.score(graph, assign)) < 1e-12
    monkeypatch.undo()


@pytest.mark.parametrize("key,groups,queries", [("int", 7, 41), ("bigint", 40, 700), ("bigint", 3, 5)])
def test_packed_fanout(spark, key, groups, queries, monkeypatch):
    graph = spark.range(4000).select(F.pmod(F.xxhash64("id"), F.lit(queries)).cast("string").alias("query"), (F.pmod(F.hash("id"), F.lit(300)) - 100).cast(key).alias("record"))
    graph = graph.union(spark.createDataFrame([(None, 3), ("1", None), ("none", 5000)], f"query string, record {key}")).localCheckpoint()  # some edges are there twice
    assign = spark.range(-120, 190).select(F.col("id").cast(key).alias("key"), F.pmod(F.xxhash64("id"), F.lit(groups)).cast("int").alias("group")).localCheckpoint()
    both(monkeypatch, lambda: Fanout(p=0.5), graph, assign)
    both(monkeypatch, lambda: Fanout(p=0.3), graph, assign)


@pytest.mark.parametrize("groups", [2, 40])
def test_packed_edge_cut(spark, groups, monkeypatch):
    edges = spark.range(3000).select(F.pmod(F.xxhash64("id"), F.lit(300)).alias("src"), F.pmod(F.hash("id"), F.lit(300)).alias("dst"), (F.col("id") % 4).alias("w")).where("src < dst").localCheckpoint()
    assign = spark.range(290).select(F.col("id").alias("key"), F.pmod(F.xxhash64("id"), F.lit(groups)).cast("int").alias("group")).localCheckpoint()
    both(monkeypatch, EdgeCut, edges, assign)


def test_a_graph_is_packed_once_and_anew_for_other_keys(spark):
    graph = spark.range(600).select((F.col("id") % 60).alias("query"), F.pmod(F.xxhash64("id"), F.lit(50)).alias("record")).localCheckpoint()
    objective, one = Fanout(p=0.5), spark.range(50).select(F.col("id").alias("key"), (F.col("id") % 4).cast("int").alias("group"))
    objective.score(graph, one)
    first = objective._held[1]
    two = one.select("key", (F.col("group") + 1).alias("group"))
    assert objective.score(graph, two) == -measures.fanout(graph, two).first()["fanout"] and objective._held[1] is first
    fewer = one.where("key < 30")
    assert objective.score(graph, fewer) == -measures.fanout(graph, fewer).first()["fanout"] and objective._held[1] is not first


def test_edges_of_a_packed_graph_are_not_shuffled_again(spark):
    graph = spark.range(400_000).select(F.expr("id div 4").alias("query"), F.pmod(F.xxhash64("id"), F.lit(5000)).alias("record")).distinct().localCheckpoint()
    assign = spark.range(5000).select(F.col("id").alias("key"), (F.col("id") % 40).cast("int").alias("group"))
    objective = Fanout(p=0.5)
    objective.score(graph, assign)
    written = lambda: spark.sparkContext._jsc.sc().statusStore().executorSummary("driver").totalShuffleWrite()
    before = written()
    objective.gains(graph, assign).count()
    assert written() - before < 6_000_000
