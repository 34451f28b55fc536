"""Queries that take all of their input."""

from pyspark.sql import functions as F

import __spark_entry__ as entry
from twotier.plans import workloads


def test_bipartite_by_rule_whole(spark, tmp_path):
    orders, parts = [(i,) for i in range(60)], [(i, i % 31) for i in range(45)]
    spark.createDataFrame(orders, "o_orderkey long").write.parquet(f"{tmp_path}/orders.parquet")
    spark.createDataFrame(parts, "p_partkey long, p_size int").write.parquet(f"{tmp_path}/part.parquet")
    found = sorted((r["query"], r["record"]) for r in entry.queries()["bipartite_by_rule_whole"](spark, str(tmp_path)).collect())
    assert found == sorted((o, p) for (o,) in orders for p, size in parts if o % 25 == size % 25)


def test_weekly_rebalance_takes_all_weeks(spark, monkeypatch):
    loads = spark.range(6 * 320).select((F.col("id") / 320).cast("int").alias("week"), (F.col("id") % 320).cast("int").alias("group"), F.lit(1.0).alias("load"))
    monkeypatch.setattr(workloads.dyn, "group_load", lambda *a, **k: loads)
    monkeypatch.setattr(workloads.dyn, "rebalance", lambda gc, *a, **k: gc.select("group", "component", F.col("component").alias("previous")))
    monkeypatch.setattr(workloads.T, "weekly_part_load", lambda *a: None)
    monkeypatch.setattr(workloads.Q, "parts", lambda spark, d: spark.range(320).select(F.col("id").alias("key")))
    found = {(r["replica"], r["week"]) for r in workloads.w16_weekly_rebalance(spark, "").collect()}
    assert found == {(r, w) for r in range(3) for w in range(6)}


def test_fanout_sweep_takes_common_words(spark, tmp_path, monkeypatch):
    """All 24 documents share a word, which is too common for ``most``; two of them share no other."""
    texts = [(i, f"common pair{chr(97 + (i // 2 if i < 22 else i))}") for i in range(24)]
    spark.createDataFrame(texts, "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    seen = []
    monkeypatch.setattr(workloads, "levels", lambda edges, keys, factors, *a, **k: [seen.append((edges, keys)) or keys.withColumn("group", F.lit(0))] * 6)
    found = entry.queries()["w10_fanout_sweep"](spark, str(tmp_path)).collect()
    assert seen[0][1].count() == 24 and len(found) == 18
    whole = {(r["src"], r["dst"]): r["w"] for r in workloads.T.doc_friend(spark, str(tmp_path), None).collect()}
    assert whole == {(a, b): 1 + (a // 2 == b // 2 and b < 22) for a in range(24) for b in range(a + 1, 24)}
    assert workloads.T.doc_friend(spark, str(tmp_path)).count() == 11
