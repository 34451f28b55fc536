"""Files, SQL functions, sinks and streams around the two levels."""

import datetime as dt

from pyspark.sql import functions as F

from twotier.functions import hashing
from twotier.operators import initial, simulators, static_level
from twotier.operators.lookup import lookup, register_views
from twotier.sources import tables as T
from twotier.streaming import monitor


def test_sql_users_look_up_the_same(spark):
    keys = spark.range(20).withColumnRenamed("id", "key")
    kg = initial.random_balanced(keys.where("key < 15"), 4)
    gc = spark.range(4).select(F.col("id").cast("int").alias("group"), (F.col("id") % 2).cast("int").alias("component"))
    register_views(kg, gc)
    hashing.register_sql(spark, 4)
    keys.createOrReplaceTempView("keys")
    found = spark.sql("SELECT k.key, coalesce(t.group, missing_group(string(k.key))) AS g FROM keys k LEFT JOIN key_group t ON t.key = k.key")
    assert {r["key"]: r["g"] for r in found.collect()} == {r["key"]: r["group"] for r in lookup(keys, kg, gc, 4).collect()}


def test_tables_by_component_by_bucket_and_by_version(spark, tmp_path):
    rows = spark.range(12).select(F.col("id").alias("key"), (F.col("id") % 3).cast("int").alias("component"))
    T.write_sharded(rows.select("key", F.lit("x").alias("value")), rows, str(tmp_path / "s"))
    assert spark.read.parquet(str(tmp_path / "s")).where("component = 1").count() == 4
    T.publish_bucketed(rows, "placed_by_key", "key", 4)
    table = spark.table("placed_by_key")
    both = table.join(table.withColumnRenamed("component", "again").hint("merge"), "key")
    assert "SortMergeJoin" in both._jdf.queryExecution().toString() and "hashpartitioning" not in both._jdf.queryExecution().executedPlan().toString()
    (tmp_path / "c.csv").write_text("component,weight,online\n1,5,true\n2,7,false\n")
    (tmp_path / "c.json").write_text('{"component": 1, "weight": 5, "online": true}\n{"component": 2, "weight": 7, "online": false}\n')
    assert sorted(T.component_file(spark, str(tmp_path / "c.csv")).collect()) == sorted(T.component_file(spark, str(tmp_path / "c.json"), "json").collect())
    for version in (3, 4):
        T.publish(rows.where(F.col("key") < version), str(tmp_path / "v"), version)
    assert T.latest(spark, str(tmp_path / "v")).count() == 4 and T.latest(spark, str(tmp_path / "v"), 3).count() == 3


def test_groups_are_repaired(spark):
    assign = spark.createDataFrame([(k, 0 if k < 9 else 1) for k in range(12)], "key long, group int")
    sizes = {r["group"]: r["n"] for r in static_level.repair_balance(assign, 2, 6).groupBy("group").agg(F.count(F.lit(1)).alias("n")).collect()}
    assert sizes == {0: 6, 1: 6}


def test_a_sampled_cache_has_about_the_same_misses(spark):
    trace = spark.range(20_000).select(F.lit(0).alias("cluster"), F.pmod(F.xxhash64("id"), F.lit(1000)).alias("record"), F.lit(dt.datetime(2024, 1, 1)).alias("ts"), F.col("id").alias("seq"))
    whole, part = (rows.agg(F.avg(F.col("miss").cast("int"))).first()[0] for rows in (simulators.miss_lru(trace, 300), simulators.sampled_lru(trace, 300, 0.25)))
    assert abs(whole - part) < 0.05


def run(stream, name, path):
    query = stream.writeStream.format("memory").queryName(name).outputMode("append").trigger(availableNow=True).option("checkpointLocation", str(path)).start()
    assert query.awaitTermination(120)
    return query.sparkSession.table(name) if hasattr(query, "sparkSession") else stream.sparkSession.table(name)


def test_streams(spark, tmp_path):
    start = dt.datetime(2024, 1, 1)
    rows = [(i, start + dt.timedelta(minutes=5 * i + (120 if i > 10 else 0)), 1, "view", 1.0, '{"k": 7}') for i in range(20)]
    rows += [rows[3], (99, start + dt.timedelta(days=3), 2, "view", 1.0, '{"k": 8}')]
    table = spark.createDataFrame(rows, monitor.EVENTS)
    for name, part in (("a", table.where("event_id < 99")), ("b", table.where("event_id = 99"))):
        part.coalesce(1).write.parquet(str(tmp_path / "in" / f"p={name}"))
    source = lambda: monitor.requests(spark, str(tmp_path / "in"))
    assert sorted(r["event_id"] for r in run(monitor.deduplicated(source()).select("event_id"), "once", tmp_path / "c1").collect()) == [*range(20), 99]
    sessions = run(monitor.user_sessions(source()), "sessions", tmp_path / "c2").collect()
    assert sorted(r["requests"] for r in sessions if r["user_id"] == 1) == [9, 12]
    assert {(r["query"], r["record"]) for r in run(monitor.log_to_edges(source()), "edges", tmp_path / "c3").collect()} == {(1, 7), (2, 8)}
    sink = monitor.rebalance_sink(str(tmp_path / "placed"), lambda batch: batch.groupBy("user_id").agg(F.count(F.lit(1)).alias("n")))
    for _ in range(2):  # a repeated batch changes nothing
        sink(table, 5)
    assert T.latest(spark, str(tmp_path / "placed")).count() == 2


def test_a_stream_of_tags_ends_and_drops_idle_state(spark, tmp_path):
    start = dt.datetime(2024, 1, 1)
    rows = [(i, start + dt.timedelta(minutes=20 * i), i % 2, "view", 0.0, "") for i in range(12)]
    spark.createDataFrame(rows, monitor.EVENTS).coalesce(1).write.parquet(str(tmp_path / "in"))
    groups = spark.createDataFrame([(0, 5), (1, 6)], "user_id long, group int")
    stream = monitor.sticky_tags(monitor.requests(spark, str(tmp_path / "in")), groups, idle="1 hours")
    query = stream.writeStream.format("memory").queryName("ended").outputMode("update").trigger(availableNow=True).option("checkpointLocation", str(tmp_path / "c")).start()
    assert query.awaitTermination(120)
    found = spark.table("ended").collect()
    assert len(found) == 12 and {(r["user_id"], r["tag"]) for r in found} == {(0, 5), (1, 6)}
    assert sorted(r["event_id"] for r in found if r["refresh"]) == [0, 1, 4, 5, 8, 9]
