"""Gains from dense rows against the plan that explodes them."""

import pytest
from pyspark.sql import functions as F

from twotier.operators import dense
from twotier.operators.objectives import Fanout


@pytest.mark.parametrize("key", ["long", "string"])
def test_dense_gains_equal_the_plan(spark, key, monkeypatch):
    monkeypatch.setattr(dense, "SLICE", 100)  # records are cut at slices
    graph = spark.range(3000).select((F.col("id") % 41).cast(key).alias("query"), (F.xxhash64("id") % 60 + 60).cast(key).alias("record")).union(spark.createDataFrame([(None, 3), (1, None), (99, 500)], "query long, record long").select(F.col("query").cast(key), F.col("record").cast(key)))
    assign = graph.where("record is not null").select(F.col("record").alias("key")).distinct().select("key", F.pmod(F.xxhash64("key"), F.lit(7)).cast("int").alias("group"))
    plain, fast = Fanout(p=0.5), Fanout(p=0.5)
    assert fast.dense_groups(graph, assign) == 7
    monkeypatch.setattr(plain, "dense_groups", lambda *a: 0)
    rows = lambda x: sorted((r["key"], r["cur"], r["best"], round(r["gain"], 5)) for r in x.gains(graph, assign).collect())
    found = rows(fast)
    assert found == rows(plain) and len(found) > 100
    assert "MapInArrow" in fast.gains(graph, assign)._jdf.queryExecution().optimizedPlan().toString()


def test_few_records_of_a_query_stay_in_the_plan(spark):
    graph = spark.range(400).select("id", (F.col("id") % 50).alias("record")).withColumnRenamed("id", "query")
    assign = spark.range(50).select(F.col("id").alias("key"), (F.col("id") % 40).cast("int").alias("group"))
    assert Fanout(p=0.5).dense_groups(graph, assign) == 0
