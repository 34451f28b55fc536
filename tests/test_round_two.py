"""Lost rows, errors that say what is wrong, cycles, replays and both levels together."""

import datetime as dt

import pytest
from pyspark.sql import functions as F

from twotier.functions.columns import bounded
from twotier.operators import dynamic_level as dyn
from twotier.operators import initial, measures, ring, routing, simulators, swap
from twotier.operators.lookup import lookup
from twotier.operators.objectives import EdgeCut
from twotier.operators.static_level import StaticConfig, StaticLevel
from twotier.operators.two_level import TwoLevel
from twotier.sources import tables as T


def at(hour, minute=0):
    return dt.datetime(2024, 1, 1, hour, minute)


def test_requests_before_the_first_version_stay(spark):
    requests = spark.createDataFrame([(1, at(1), 5), (2, at(3), 5), (3, at(3), None)], "request long, ts timestamp_ntz, user long")
    versions = spark.createDataFrame([(0, at(2), 5, 4)], "version int, valid_from timestamp_ntz, key long, group int")
    found = {r["request"]: r["newest"] for r in routing.newest_group(requests, versions, 10).collect()}
    assert found.keys() == {1, 2, 3} and found[2] == 4 and 0 <= found[1] < 10


@pytest.mark.parametrize("rule", [routing.sticky_by_hour, routing.sticky_exact])
def test_strangers_share_no_tag(spark, rule):
    rows = [(1, at(1, 1), None, 3), (2, at(1, 2), None, 4), (3, at(1, 1), 9, 5), (4, at(1, 2), 9, 6)]
    found = {r["request"]: (r["tag"], r["refresh"]) for r in rule(spark.createDataFrame(rows, "request long, ts timestamp_ntz, user long, newest int")).collect()}
    assert found == {1: (3, True), 2: (4, True), 3: (5, True), 4: (5, False)}


def test_greedy_says_what_is_missing(spark):
    loads = spark.createDataFrame([(g, 1.0) for g in range(5)], "group int, load double")
    with pytest.raises(ValueError, match="do not fit"):
        dyn.greedy(loads, T.components(spark, 2), per_component=2)
    with pytest.raises(ValueError, match="online"):
        dyn.greedy(loads, T.components(spark, 2).withColumn("online", F.lit(False)))
    with pytest.raises(ValueError, match="more than 3"):
        bounded(spark.range(4), 3, "rows")


def test_keys_of_a_group_without_component_stay(spark):
    kg = spark.createDataFrame([(1, 0), (2, 1)], "key long, group int")
    gc = spark.createDataFrame([(0, 7)], "group int, component int")
    assert {r["key"]: r["component"] for r in lookup(kg.select("key"), kg, gc, 2).collect()} == {1: 7, 2: None}


def test_unknown_records_count_by_the_missing_key_rule(spark):
    bip = spark.createDataFrame([(1, r) for r in range(20)], "query long, record long")
    none = spark.createDataFrame([], "key long, group int")
    assert measures.touched(bip, none).isEmpty()
    assert measures.touched(bip, none, n_groups=5).agg(F.sum("n")).first()[0] == 20


def test_circulation_leaves_no_cycle():
    counts = {(i, (i + 1) % 9): 2 + i % 3 for i in range(9)} | {(3, 0): 1, (5, 3): 4, (0, 5): 1}
    quota = swap.circulation(counts)
    groups = {g for e in counts for g in e}
    assert all(sum(n for (a, _), n in quota.items() if a == g) == sum(n for (_, b), n in quota.items() if b == g) for g in groups)
    left = {e: counts[e] - quota[e] for e in counts if counts[e] > quota[e]}
    assert all(quota[e] <= counts[e] for e in counts) and any(quota.values())
    while left:  # groups without a way out can be taken away until none is left
        ends = {g for g in groups if not any(a == g for a, _ in left)}
        less = {e: n for e, n in left.items() if e[1] not in ends}
        assert len(less) < len(left)
        left = less


def test_both_ways_of_choosing_agree(spark):
    rows = [(k, k % 3, (k + 1 + k % 2) % 3, (k * 7) % 5 + 1) for k in range(300)]
    prop = spark.createDataFrame(rows, "key long, cur int, best int, gain long")
    assert sorted(map(tuple, swap.swap_pairwise(prop).collect())) == sorted(map(tuple, swap.swap_pairwise(prop, by_level=True).collect()))


def test_groups_are_split_evenly(spark):
    start = initial.random_balanced(spark.range(101).withColumnRenamed("id", "key"), 4)
    fine = initial.split_groups(start, 3)
    both = start.join(fine.withColumnRenamed("group", "fine"), "key")
    assert both.where("fine div 3 <> group").isEmpty() and fine.count() == 101
    assert {r["n"] for r in fine.groupBy("group").agg(F.count(F.lit(1)).alias("n")).collect()} <= {8, 9}


def test_coarse_to_fine_finds_communities(spark):
    edges = [(a, b, 1) for c in range(4) for a in range(c * 10, c * 10 + 10) for b in range(a + 1, c * 10 + 10)]
    graph, keys = spark.createDataFrame(edges, "src long, dst long, w long"), spark.range(40).withColumnRenamed("id", "key")
    run = StaticLevel(EdgeCut(), StaticConfig(1, max_iter=2, participation=0.8))
    fine = run.fit_levels(graph, keys, (2, 2))[-1]
    start = initial.random_balanced(keys, 4)
    assert measures.group_imbalance(fine).first()["largest"] == 10
    assert measures.edge_locality(graph, fine).first()["locality"] > measures.edge_locality(graph, start).first()["locality"]


def test_replay_is_rebalancing_window_by_window(spark):
    groups, comps = 12, T.components(spark, 3, [40, 40, 40])
    loads = spark.range(4 * groups).select((F.col("id") / groups).cast("int").alias("window"), (F.col("id") % groups).cast("int").alias("group"), ((F.col("id") * 13) % 17 + 2).cast("double").alias("load"))
    start = ring.rendezvous(spark.range(groups).select(F.col("id").cast("int").alias("group")), comps, "group")
    found = sorted((r["replica"], r["step"], r["moved_groups"], round(r["imbalance"], 9)) for r in dyn.replay(loads, start.crossJoin(spark.range(2).select(F.col("id").cast("int").alias("replica"))), comps, 0.1, 0.01).collect())
    gc, memory, want = T.saved(start, "start"), [], []
    for w in range(4):
        now = loads.where(F.col("window") == w).select("group", "load")
        new = T.saved(dyn.rebalance(gc, now, comps, 0.1, 0.01, memory=spark.createDataFrame(memory, "group int, component int, last_seen int") if memory else None), "step")
        held = new.join(now, "group").groupBy("component").agg(F.sum("load").alias("load"))
        moved = new.where("component <> previous").collect()
        want.append((w, len(moved), round(measures.component_imbalance(held, comps).first()["imbalance"], 6)))
        memory += [(r["group"], r["previous"], w + 1) for r in moved]
        gc = new.select("group", "component")
    assert [(s, m, round(i, 6)) for r, s, m, i in found if r == 1] == want and sum(m for _, m, _ in want)


def test_failure_spike_counts_text_clusters(spark):
    rows = [(at(1), c, r, i) for i, (c, r) in enumerate([(1, "x"), (1, "y"), (2, "x")])] + [(at(3), 1, "x", 9), (at(3), 1, "z", 10)]
    trace = spark.createDataFrame(rows, "ts timestamp_ntz, cluster int, record string, seq long")
    found = simulators.failure_spike(trace, 1, "2024-01-01 02:00:00", "2024-01-01 04:00:00").first()
    assert (found["accesses"], found["usual_misses"], found["misses_after_loss"], found["extra_misses"]) == (2, 1, 2, 1)


def test_table_outage_issues_nothing(spark):
    requests = spark.createDataFrame([(1, 5, 3), (2, 5, None), (3, None, None)], "request long, user long, tag int")
    arcs = ring.build_ring(T.components(spark, 3))
    table = spark.createDataFrame([(5, 2)], "key long, group int")
    issued = {r["request"]: (r["served"], r["issued"]) for r in routing.issue_tags(requests, table, arcs, 4).collect()}
    assert issued == {1: ("tag", None), 2: ("random", 2), 3: ("random", None)}
    out = {r["request"]: (r["served"], r["issued"]) for r in routing.issue_tags(requests, None, arcs, 4).collect()}
    assert out == {1: ("tag", None), 2: ("random", None), 3: ("random", None)}


def test_two_levels_shift_groups_not_objects(spark):
    keys = spark.range(64).withColumnRenamed("id", "key")
    edges = spark.range(63).select(F.col("id").alias("src"), (F.col("id") + 1).alias("dst"), F.lit(1).cast("long").alias("w"))
    load = keys.select("key", F.lit(1.0).alias("load"))
    both = TwoLevel(EdgeCut(), T.components(spark, 2), 4, {"max_iter": 2, "participation": 0.8}).fit(edges, keys, load)
    assert both.n_groups == 8 and both.group_component.groupBy("component").count().collect()[0]["count"] == 4
    before = both.lookup(keys).collect()
    moves = both.shift(spark.createDataFrame([(g, 8.0 if g < 7 else 30.0) for g in range(8)], "group int, load double"), T.components(spark, 2, [50, 50]), theta=0.05)
    after = {r["key"]: r for r in both.lookup(keys).collect()}
    assert moves.count() >= 1 and all(after[r["key"]]["group"] == r["group"] for r in before)


def test_large_groups_are_paired_in_parts(spark, monkeypatch):
    from twotier.operators import graph

    rows = spark.createDataFrame([(0, m) for m in range(30)] + [(1, m) for m in range(5)], "query long, record long")
    want = sorted((a, b, 2 if b < 5 else 1) for a in range(30) for b in range(a + 1, 30))
    monkeypatch.setattr(graph, "PAIR_BLOCK", 7)
    assert sorted(map(tuple, graph.co_access_graph(rows).collect())) == want


def test_sketched_percentiles_are_near(spark):
    rows = spark.range(1000).select(F.col("id").cast("double").alias("latency"), F.lit(1).alias("fanout"))
    exact, near = simulators.latency_summary(rows).first(), simulators.latency_summary(rows, exact=False).first()
    assert all(abs(exact[k] - near[k]) < 2 for k in ("median", "p75", "p99"))
