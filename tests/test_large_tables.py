"""Queries on tables larger than a driver or one shuffle should hold."""

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from tests.conftest import SF
from twotier.operators import graph, measures, ring
from twotier.sources import tables as T


def test_delay_probability_reads_orders_and_lines(spark):
    con = duckdb.connect()
    for table in ("orders", "lineitem"):
        con.execute(f"CREATE VIEW {table} AS SELECT * FROM '{SF}/{table}.parquet'")
    found = entry.queries()["w15_delay_prob"](spark, SF)
    assert len(found.inputFiles()) == 2
    assert sorted(map(tuple, found.collect())) == sorted(con.execute(entry.oracle_sql()["w15_delay_prob"]).fetchall())


def test_rule_edges_are_not_shuffled(spark, monkeypatch):
    """Equal edges come from queries of several kinds only; repeated rows and nulls are no edges of their own."""
    asks = spark.createDataFrame([(1, 0), (1, 0), (2, 0), (2, 1), (3, 1), (4, None), (None, 1)], "query long, kind long")
    rule = spark.createDataFrame([(0, 7), (0, 8), (1, 7), (1, 7), (1, None), (None, 9), (2, 5)], "kind long, record long")
    want = sorted(map(str, [(1, 7), (1, 8), (2, 7), (2, 8), (2, None), (3, 7), (3, None), (None, 7), (None, None)]))
    assert sorted(str(tuple(r)) for r in graph.bipartite_from_rule(asks, rule).collect()) == want
    monkeypatch.setattr(graph, "RULE_BROADCAST", 0)
    assert sorted(str(tuple(r)) for r in graph.bipartite_from_rule(asks, rule).collect()) == want
    monkeypatch.undo()
    many = spark.range(3000).select(F.col("id").alias("query"), (F.col("id") % 2).alias("kind"))
    records = spark.range(2000).select((F.col("id") % 2).alias("kind"), F.col("id").alias("record"))
    edges = graph.bipartite_from_rule(many, records)
    assert edges.count() == 3_000_000
    written = lambda: spark.sparkContext._jsc.sc().statusStore().executorSummary("driver").totalShuffleWrite()
    before = written()
    edges.write.format("noop").mode("overwrite").save()
    assert written() - before < 500_000  # 3,000,000 edges took over 10 MB


@pytest.mark.parametrize("key", ["long", "string"])
def test_large_ring_is_searched_by_block(spark, key, monkeypatch):
    monkeypatch.setattr(ring, "RING_BLOCK", 50)
    comps = T.components(spark, 9, [1, 2, 3, 0, 5, 1, 1, 2, 4])
    ids = spark.range(500).select(F.when(F.col("id") % 7 != 0, F.col("id") % 90).cast(key).alias("key"), "id")
    arcs = ring.build_ring(comps)
    found = ring.ring_lookup_searched(ids, arcs, most=10)
    assert found.columns == ["key", "id", "component"]
    want = {(r["id"], r["component"]) for r in ring.ring_lookup(ids, arcs).collect()}
    assert {(r["id"], r["component"]) for r in found.collect()} == want and len(want) == found.count() > 400
    rows = sorted((r["lo"], r["hi"]) for r in arcs.collect())
    assert rows[0][0] == 0 and rows[-1][1] == 1 << 60 and all(a[1] == b[0] for a, b in zip(rows, rows[1:]))


def test_friends_are_counted_without_all_pairs(spark):
    """A popular record's readers are 4,498,500 pairs; only friends are looked up."""
    trace = spark.range(3000).select(F.col("id").alias("user"), F.lit(1).cast("long").alias("record")).union(spark.createDataFrame([(0, 2), (1, 2), (2, 2), (0, 2), (None, 2), (5, None)], "user long, record long"))
    edges = spark.createDataFrame([(0, 1, 4), (2, 7, 4), (9, 5000, 4)], "src long, dst long, w long")
    found = measures.friend_given_coaccess(trace, edges, 3000)
    assert "Generate" not in found._jdf.queryExecution().optimizedPlan().toString()  # pairs_within deals large groups by one
    assert tuple(found.first())[:2] == (3000 * 2999 // 2 + 3, 3)
    none = measures.friend_given_coaccess(trace.where("user = 5"), edges, 3000).first()
    assert none["coaccess_pairs"] is None and none["friend_pairs"] is None
