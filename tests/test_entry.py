"""The registry, plans and streams."""

import datetime as dt

import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from tests.conftest import SF


def test_registry():
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_flagship(spark):
    from twotier.plans.queries import flagship

    rows = {r["assignment"]: r["fanout"] for r in flagship(spark, SF).collect()}
    assert rows["optimised groups"] < rows["random groups"] and rows["optimised components"] <= rows["optimised groups"]


@pytest.mark.parametrize("name", ["ring_users", "lookup_two_step"])
def test_no_nested_loops(spark, name):
    plan = entry.queries()[name](spark, SF)._jdf.queryExecution().executedPlan().toString()
    assert "NestedLoop" not in plan and "Cartesian" not in plan


def test_results_do_not_depend_on_partitions(spark):
    found = []
    for n in ("1", "7"):
        spark.conf.set("spark.sql.shuffle.partitions", n)
        found.append(sorted(map(tuple, entry.queries()["fanout_gains"](spark, SF).collect())))
    spark.conf.set("spark.sql.shuffle.partitions", "4")
    assert found[0] == found[1]


def test_stream_equals_batch(spark, tmp_path):
    from twotier.streaming import monitor

    rows = [(i, dt.datetime(2024, 1, 1) + dt.timedelta(minutes=7 * i), i % 5, "view", float(i), '{"k": 1}') for i in range(200)]
    batch = spark.createDataFrame(rows, monitor.EVENTS)
    path = str(tmp_path / "in")
    batch.orderBy("ts").coalesce(1).write.parquet(path)
    users = spark.createDataFrame([(u, u % 2) for u in range(5)], "user_id long, component int")
    stream = monitor.load_monitor(monitor.requests(spark, path), users)
    q = stream.writeStream.format("memory").queryName("loads").outputMode("append").trigger(availableNow=True).option("checkpointLocation", str(tmp_path / "c1")).start()
    q.awaitTermination()
    got = {(r["start"], r["component"]): r["requests"] for r in spark.table("loads").collect()}
    want = {(r["start"], r["component"]): r["n"] for r in batch.join(users, "user_id").groupBy(F.date_trunc("hour", F.col("ts").cast("timestamp")).alias("start"), "component").agg(F.count(F.lit(1)).alias("n")).collect()}
    assert got and all(want[k] == v for k, v in got.items())
    groups = spark.createDataFrame([(u, u) for u in range(5)], "user_id long, group int")
    q = monitor.sticky_tags(monitor.requests(spark, path), groups).writeStream.format("memory").queryName("tags").outputMode("update").trigger(availableNow=True).option("checkpointLocation", str(tmp_path / "c2")).start()
    q.awaitTermination()
    assert spark.table("tags").count() == 200 and spark.table("tags").where("tag <> user_id").count() == 0
