"""Hand-worked cases: gains, swaps, placements, caches and tags."""

import datetime as dt

import pytest
from pyspark.sql import functions as F

from twotier.operators import dynamic_level as dyn
from twotier.operators import graph, initial, measures, ring, routing, simulators, swap
from twotier.operators.objectives import EdgeCut, Fanout
from twotier.operators.static_level import StaticConfig, StaticLevel


def frame(spark, rows, schema):
    return spark.createDataFrame(rows, schema)


def assignment(spark, **groups):
    return frame(spark, [(k, g) for g, keys in enumerate(groups.values()) for k in keys], "key long, group int")


def test_edge_cut_step(spark):
    edges = graph.unipartite(frame(spark, [(0, 1), (1, 2), (0, 2), (3, 4), (4, 5), (3, 5), (2, 3), (3, 3)], "src long, dst long"))
    start = assignment(spark, x=[0, 1, 3], y=[2, 4, 5])
    assert measures.edge_locality(edges, start).first()["cut"] == 5
    gains = {r["key"]: r["gain"] for r in EdgeCut().gains(edges, start).collect()}
    assert gains[2] == 3 and gains[3] == 3 - 0 and all(g <= 0 for k, g in gains.items() if k not in (2, 3))
    end = swap.apply_moves(start, swap.swap_pairwise(EdgeCut().gains(edges, start).where("gain >= 1")))
    found = measures.edge_locality(edges, end).first()
    assert found["cut"] == 1 and found["locality"] == round(6 / 7, 6)


def test_fanout_step(spark):
    a, b, c, d, e, f = range(6)
    bip = frame(spark, [(1, a), (1, b), (2, a), (2, b), (2, c), (3, d), (3, e), (4, c), (4, d), (4, e), (4, f)], "query long, record long")
    start = assignment(spark, x=[a, b, d], y=[c, e, f])
    assert measures.fanout(bip, start).first()["fanout"] == 1.75
    gains = {r["key"]: r["gain"] for r in Fanout().gains(bip, start).collect()}
    assert gains == {a: -1, b: -1, c: 1, d: 2, e: 1, f: 0}
    moves = swap.swap_pairwise(Fanout().gains(bip, start).where("gain >= 1"))
    assert {r["key"] for r in moves.collect()} == {c, d}
    assert measures.fanout(bip, swap.apply_moves(start, moves)).first()["fanout"] == 1.25


def test_smoothed_fanout_at_one_is_fanout(spark):
    bip = frame(spark, [(q, r) for q in range(6) for r in range(8) if (q * 3 + r) % 4], "query long, record long")
    start = initial.random_balanced(frame(spark, [(i,) for i in range(8)], "key long"), 2)
    exact = {(r["key"], float(r["gain"])) for r in Fanout().gains(bip, start).collect()}
    near = {(r["key"], round(r["gain"], 3)) for r in Fanout(p=1 - 1e-9).gains(bip, start).collect()}
    assert exact == near


def test_single_move_gain_is_the_change_of_the_objective(spark):
    bip = frame(spark, [(q, r) for q in range(9) for r in range(7) if (q * 5 + r * 3) % 4 < 2], "query long, record long")
    start = initial.random_balanced(frame(spark, [(i,) for i in range(7)], "key long"), 3)
    n = bip.select("query").distinct().count()
    before = measures.fanout(bip, start).first()["fanout"]
    for r in Fanout().gains(bip, start).collect():
        moved = start.withColumn("group", F.when(F.col("key") == r["key"], r["best"]).otherwise(F.col("group")))
        assert round((before - measures.fanout(bip, moved).first()["fanout"]) * n) == r["gain"]


def test_chase_is_damped(spark):
    edges = frame(spark, [(0, 1, 1), (2, 3, 1)], "src long, dst long, w long")
    start = assignment(spark, x=[0, 2], y=[1, 3])
    level = StaticLevel(EdgeCut(), StaticConfig(2, max_iter=40, participation=0.5, tolerance=-1))
    assert measures.edge_locality(edges, level.fit(edges, graph.keys_of(edges), start)).first()["locality"] == 1.0
    sizes = {r["count"] for r in level.fit(edges, graph.keys_of(edges), start).groupBy("group").count().collect()}
    assert sizes == {2}


def test_circulation_uses_cycles():
    quota = swap.circulation({(0, 1): 3, (1, 0): 1, (1, 2): 2, (2, 0): 2})
    assert quota == {(0, 1): 3, (1, 0): 1, (1, 2): 2, (2, 0): 2}


def test_limit_moves_keeps_exchanges_whole(spark):
    prop = frame(spark, [(1, 0, 1, 5), (2, 1, 0, 4), (3, 0, 1, 1), (4, 1, 0, 1)], "key long, cur int, best int, gain long")
    assert {r["key"] for r in swap.limit_moves(prop, 3).collect()} == {1, 2}


def test_warm_start(spark):
    previous = frame(spark, [(0, 0), (1, 0), (2, 1), (3, 1)], "key long, group int")
    new = initial.warm_start(previous, frame(spark, [(k,) for k in (0, 1, 2, 4, 5, 6)], "key long"), 2)
    found = {r["key"]: r["group"] for r in new.collect()}
    assert (found[0], found[1], found[2]) == (0, 0, 1) and sorted(found.values()) == [0, 0, 0, 1, 1, 1]


def test_delay_probability(spark):
    bip = frame(spark, [(0, r) for r in range(10)] + [(1, 0), (1, 1)], "query long, record long")
    kg = frame(spark, [(r, r) for r in range(10)], "key long, group int")
    found = {r["fanout"]: r["delay_probability"] for r in measures.delay_probability(bip, kg, 0.01).collect()}
    assert found == {10: 0.095618, 2: 0.0199}


@pytest.mark.parametrize(("capacity", "misses"), [(2, 5), (3, 3)])
def test_lru(spark, capacity, misses):
    trace = frame(spark, [(0, r, dt.datetime(2024, 1, 1, 0, i), i) for i, r in enumerate("ABACBA")], "cluster int, record string, ts timestamp_ntz, seq long")
    assert simulators.miss_lru(trace, capacity).where("miss").count() == misses
    assert simulators.miss_infinite(trace).where("miss").count() == 3


def test_ring_moves_only_what_it_must(spark):
    ids = spark.range(2000).select(F.col("id").alias("key"))

    def owner(weights, online=None):
        comps = frame(spark, [(i, w, online is None or i in online) for i, w in enumerate(weights)], "component int, weight long, online boolean")
        return {r["key"]: r["component"] for r in ring.ring_lookup(ids, ring.build_ring(comps)).collect()}

    even, more, less = owner([1, 1, 1, 1]), owner([1, 1, 1, 2]), owner([1, 1, 1, 1], {0, 1, 3})
    assert len(even) == 2000
    assert {more[k] for k in even if even[k] != more[k]} == {3}
    assert {even[k] for k in even if even[k] != less[k]} == {2}


def test_serpentine(spark):
    loads = frame(spark, [(i, 8 - i) for i in range(8)], "group int, load long")
    sums = {r["component"]: r["s"] for r in dyn.serpentine(loads, 2).groupBy("component").agg(F.sum("load").alias("s")).collect()}
    assert sums == {0: 18, 1: 18}


def test_greedy_respects_counts(spark):
    loads = frame(spark, [(i, float(i % 7 + 1)) for i in range(24)], "group int, load double")
    comps = frame(spark, [(i, 1, True) for i in range(4)], "component int, weight long, online boolean")
    found = dyn.greedy(loads, comps, per_component=6, replicas=2)
    assert {r["count"] for r in found.groupBy("replica", "component").count().collect()} == {6}


def test_rebalance(spark):
    gc = frame(spark, [(0, 0), (1, 0), (2, 0), (3, 1)], "group int, component int")
    loads = frame(spark, [(0, 6.0), (1, 4.0), (2, 3.0), (3, 5.0)], "group int, load double")

    def moved(*comps):
        out = dyn.rebalance(gc, loads, frame(spark, list(comps), "component int, weight long, online boolean"), theta=0.1)
        return {r["group"]: r["component"] for r in out.where("component <> previous").collect()}

    assert moved((0, 10, True), (1, 10, True)) == {2: 1}
    assert moved((0, 10, True), (1, 10, False))[3] == 0


def test_sticky_tags(spark):
    start = dt.datetime(2024, 1, 1)
    rows = [(i, start + dt.timedelta(minutes=m), 1, 1 if m < 40 else 2) for i, m in enumerate((0, 30, 59, 61, 130))]
    req = frame(spark, rows, "request long, ts timestamp_ntz, user long, newest int")
    for sticky in (routing.sticky_exact, routing.sticky_by_hour):
        found = {r["request"]: (r["tag"], r["refresh"]) for r in sticky(req).collect()}
        assert [found[i][0] for i in range(5)] == [1, 1, 1, 2, 2]
        assert [found[i][1] for i in range(5)] == [True, False, False, True, True]


def test_asof(spark):
    from twotier.functions.columns import asof

    left = frame(spark, [(1, 5), (1, 9), (2, 1)], "k int, t int")
    versions = frame(spark, [(1, 4, "a"), (1, 9, "b")], "k int, t int, v string")
    assert {(r["k"], r["t"]): r["v"] for r in asof(left, versions, "t", ["k"], ["v"]).collect()} == {(1, 5): "a", (1, 9): "b", (2, 1): None}


def test_publish_and_latest(spark, tmp_path):
    from twotier.sources import tables

    path = str(tmp_path / "t")
    for v in (1, 2):
        tables.publish(frame(spark, [(1, v)], "key long, group int"), path, v, "key")
    assert tables.latest(spark, path).first()["group"] == 2
    assert tables.latest(spark, path, 1).first()["group"] == 1
