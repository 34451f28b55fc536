"""The experiment workloads on the given tables. Fit on what came before a date, judge on what came after."""

from __future__ import annotations

import datetime as dt

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from twotier.functions.hashing import hash_group
from twotier.operators import dynamic_level as dyn
from twotier.operators import graph, initial, measures, ring, simulators
from twotier.operators.lookup import lookup
from twotier.operators.objectives import EdgeCut, Fanout
from twotier.operators.static_level import StaticConfig, StaticLevel
from twotier.operators.two_level import TwoLevel
from twotier.plans import queries as Q
from twotier.plans.queries import query
from twotier.sources import tables as T

CUT = "2000-01-01"
#: Rounds of each level of a run from coarse to fine, or of a plain run.
ROUNDS = 4


def rows(spark: SparkSession, values: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(values, schema)


def optimise(edges: DataFrame, keys: DataFrame, groups: int, objective, rounds: int = ROUNDS, participation: float = 0.5, **more) -> DataFrame:
    return StaticLevel(objective, StaticConfig(groups, max_iter=rounds, participation=participation, **more)).fit(edges, keys)


def levels(edges: DataFrame, keys: DataFrame, factors: tuple[int, ...], objective, rounds: int = ROUNDS, **more) -> list[DataFrame]:
    """Coarse to fine; the table of every level."""
    return StaticLevel(objective, StaticConfig(1, max_iter=rounds, participation=0.8, **more)).fit_levels(edges, keys, factors)


def groups_to_components(spark, groups: int, n: int) -> DataFrame:
    return spark.range(groups).select(F.col("id").cast("int").alias("group"), (F.col("id") % n).cast("int").alias("component"))


@query()
def w2_locality_sweep(spark, d):
    """Edge locality and balance against the number of groups, random and optimised, for documents and for customers."""
    out = []
    for name, edges, keys in (("documents", T.doc_friend(spark, d), Q.docs(spark, d)), ("customers", T.cust_friend(spark, d), Q.customers(spark, d))):
        edges = T.saved(edges, "edges")
        for kg, n in zip(levels(edges, keys, (4, 2, 2, 2, 2, 2), EdgeCut(), 3), (4, 8, 16, 32, 64, 128), strict=True):
            start = T.saved(initial.random_balanced(keys, n), "assign")
            out.append((name, n, measures.edge_locality(edges, start).first()["locality"], measures.edge_locality(edges, kg).first()["locality"], measures.group_imbalance(kg).first()["imbalance"]))
            T.forget(start)
    return rows(spark, out, "graph string, groups int, random_locality double, locality double, imbalance double")


def weekly(spark, d, weeks: int = 4) -> list[DataFrame]:
    """Friendship graphs of customers as they stand at the cut and at the end of each week after it."""
    first = dt.date.fromisoformat(CUT)
    return [T.saved(T.cust_friend(spark, d, 3, until=str(first + dt.timedelta(weeks=w))), "week") for w in range(weeks + 1)]


@query()
def w4_locality_decay(spark, d):
    """Locality of one frozen table on the graphs of the next four weeks; new objects take the missing-key rule."""
    graphs = weekly(spark, d)
    kg = levels(graphs[0], graph.keys_of(graphs[0]), (2, 2, 2, 2), EdgeCut())[-1]
    gc = groups_to_components(spark, 16, 16)
    out = []
    for w, g in enumerate(graphs):
        full = lookup(graph.keys_of(g), kg, gc, 16)
        out.append((w, measures.edge_locality(g, full).first()["locality"], full.where("not known").count()))
    series = rows(spark, out, "week int, locality double, new_keys long")
    return series.join(measures.slope(series, "week", "locality"), F.lit(True))


@query()
def w5_weekly_update(spark, d):
    """Four weekly warm updates against cold runs: locality, balance and churn."""
    graphs = weekly(spark, d)
    kg = levels(graphs[0], graph.keys_of(graphs[0]), (2, 2, 2, 2), EdgeCut())[-1]
    out = []
    for w, g in enumerate(graphs[1:], 1):
        keys = graph.keys_of(g)
        warm = StaticLevel(EdgeCut(), StaticConfig(16, max_iter=1, participation=0.5, max_moved_fraction=0.02)).update(kg, g, keys)
        cold = optimise(g, keys, 16, EdgeCut(), 3)
        for name, new in (("warm", warm), ("cold", cold)):
            out.append((w, name, measures.edge_locality(g, new).first()["locality"], measures.group_imbalance(new).first()["imbalance"], measures.churn(kg, new).first()["churn"]))
        T.forget(cold)
        kg = warm
    return rows(spark, out, "week int, run string, locality double, imbalance double, churn double")


@query()
def w18_run_cost(spark, d):
    """Cost of a full run against an incremental one after a week: rounds, objects moved, seconds and locality."""
    old, new = weekly(spark, d, 1)
    first = StaticLevel(EdgeCut(), StaticConfig(16, max_iter=ROUNDS, participation=0.8))
    kg = first.fit_levels(old, graph.keys_of(old), (2, 2, 2, 2))[-1]
    full = StaticLevel(EdgeCut(), StaticConfig(16, max_iter=ROUNDS, participation=0.8))
    warm = StaticLevel(EdgeCut(), StaticConfig(16, max_iter=2, participation=0.8))
    found = [("full", full, full.fit_levels(new, graph.keys_of(new), (2, 2, 2, 2))[-1]), ("incremental", warm, warm.update(kg, new, graph.keys_of(new)))]
    out = [(name, sum(h["iter"] > 0 for h in run.history), sum(h["moved"] for h in run.history), float(sum(h["seconds"] for h in run.history)), measures.edge_locality(new, table).first()["locality"], measures.churn(kg, table).first()["churn"]) for name, run, table in found]
    return rows(spark, out, "run string, rounds int, moves long, seconds double, locality double, churn double")


@query()
def longer_run(spark, d):
    """An exploratory run of few rounds against a longer one: score by round."""
    edges = T.saved(T.doc_friend(spark, d), "edges")
    out = []
    for name, most in (("exploratory", 2), ("longer", 10)):
        run = StaticLevel(EdgeCut(), StaticConfig(Q.G, max_iter=most, participation=0.8, tolerance=None))
        run.fit(edges, Q.docs(spark, d))
        out += [(name, h["iter"], h["moved"], h["score"]) for h in run.history]
    return rows(spark, out, "run string, round int, moved long, locality double")


def drawn(groups: int, test: int, salt: str = "47") -> list[int]:
    """The groups under test, drawn by a hash that no other step uses."""
    import hashlib

    return sorted(sorted(range(groups), key=lambda g: hashlib.md5(f"{salt}:{g}".encode()).hexdigest())[:test])


def arms(spark, d):
    """The structured trace with two clusters: users of groups drawn at random at one, as many others at the other. Halfway the table is updated, and both follow the new one."""
    edges, keys = T.saved(T.doc_friend(spark, d), "edges"), Q.docs(spark, d)
    old = levels(edges, keys, (2, 2, 2, 2), EdgeCut(), 3)[-1]
    new = StaticLevel(EdgeCut(), StaticConfig(16, max_iter=1, participation=0.5, max_moved_fraction=0.02)).update(old, edges, keys)
    trace = T.trace_docs(spark, d).where("ts >= timestamp_ntz '2024-01-11 00:00:00' and ts < timestamp_ntz '2024-01-21 00:00:00'")
    out = None
    for kg, when in ((old, "ts < timestamp_ntz '2024-01-16 00:00:00'"), (new, "ts >= timestamp_ntz '2024-01-16 00:00:00'")):
        split = T.saved(Q.control_split(kg, drawn(16, 2)), "arms")
        part = trace.where(when).join(split, "user").withColumnRenamed("arm", "cluster")
        out = part if out is None else out.unionByName(part)
    return out


@query()
def w6_test_control_miss(spark, d):
    """Miss rate and modelled idle rate at a cluster with whole groups against one with other users, by day; the table is updated on the sixth day."""
    trace = T.saved(arms(spark, d), "trace")
    by_day = simulators.miss_rates(simulators.miss_infinite(trace).withColumn("day", F.to_date("ts")), "cluster", "day")
    wide = simulators.modelled_idle(by_day).groupBy("day").pivot("cluster", ["test", "control"]).agg(F.first("miss_rate").alias("miss"), F.first("idle").alias("idle"))
    return wide.select("day", "test_miss", "control_miss", measures.r6(F.col("test_miss") / F.col("control_miss") - 1).alias("miss_change"), measures.r6(F.col("test_idle") - F.col("control_idle")).alias("idle_change"))


@query()
def w6_update_smoothness(spark, d):
    """How the update in the middle of the test shows in the miss rates of either cluster."""
    by_day = T.saved(simulators.miss_rates(simulators.miss_infinite(T.saved(arms(spark, d), "trace")).withColumn("day", F.to_date("ts")), "cluster", "day"), "series")
    each = [measures.step_change(by_day.where(F.col("cluster") == c), "day", "miss_rate", dt.date(2024, 1, 16)).withColumn("cluster", F.lit(c)) for c in ("test", "control")]
    return each[0].unionByName(each[1])


@query()
def w7_working_set(spark, d):
    sets = simulators.working_set(arms(spark, d)).groupBy("day").pivot("cluster", ["test", "control"]).agg(F.first("bytes"))
    return sets.select("day", "test", "control", measures.r6(F.col("test") / F.col("control") - 1).alias("change"))


def friend_fetch(spark, d, most: int | None = 20):
    edges = T.saved(T.doc_friend(spark, d, most), "edges")
    return edges, T.saved(graph.neighbour_queries(edges), "queries")


@query()
def w9_fanout_40(spark, d):
    """40 servers: fanout and modelled latency of hash placement, of optimised groups, and of these with serial servers; of three logs."""
    edges, friends = friend_fetch(spark, d)
    sample = T.latency_sample(spark, d)
    out = []
    for log, bip, keys in (("friends of documents", friends, graph.keys_of(edges)), ("orders of parts", T.saved(T.order_part(spark, d), "edges"), Q.parts(spark, d)), ("customers of parts", T.saved(T.cust_part(spark, d), "edges"), Q.parts(spark, d))):
        hashed = keys.select("key", hash_group(F.col("key"), 40).alias("group"))
        best = levels(bip, keys, (2, 2, 2, 5), Fanout(p=0.5), 3, min_gain=1e-6)[-1]
        for name, kg, parallel in (("hash", hashed, True), ("optimised", best, True), ("optimised, serial servers", best, False), ("hash, serial servers", hashed, False)):
            s = simulators.latency_summary(simulators.query_latency(bip, kg, sample, parallel=parallel)).first()
            out.append((log, name, s["fanout"], s["mean_latency"], s["median"], s["p75"], s["p99"], measures.max_subrequest(bip, kg).first()["mean_max_subrequest"]))
    return rows(spark, out, "log string, placement string, fanout double, mean_latency double, median double, p75 double, p99 double, mean_max_subrequest double")


@query()
def w10_fanout_sweep(spark, d):
    """Fanout against the number of groups for hash placement and for both objectives, from 4 to 320 groups. Friends share any word, however many documents have it."""
    edges, bip = friend_fetch(spark, d, None)
    keys = graph.keys_of(edges)
    counts, out = (4, 8, 40, 80, 160, 320), []
    tables = {"edge cut": levels(edges, keys, (4, 2, 5, 2, 2, 2), EdgeCut(), 3), "fanout": levels(bip, keys, (4, 2, 5, 2, 2, 2), Fanout(p=0.5), 3, min_gain=1e-6)}
    for i, n in enumerate(counts):
        for name, kg in (("hash", keys.select("key", hash_group(F.col("key"), n).alias("group"))), *((k, t[i]) for k, t in tables.items())):
            out.append((n, name, round(measures.fanout(bip, kg).first()["fanout"], 6)))
    return rows(spark, out, "groups int, placement string, fanout double")


@query()
def w11_ratio8_placement(spark, d):
    """320 groups of parts on 40 components, eight each, by load: balance and fanout of groups and components."""
    bip = T.saved(T.order_part(spark, d), "edges")
    kg = optimise(bip, Q.parts(spark, d), 320, Fanout(p=0.5), 3, min_gain=1e-6)
    log = T.load(spark, d, "lineitem").select(F.col("l_partkey").alias("key"), T.money(F.col("l_quantity")).alias("load"))
    load = T.saved(dyn.group_load(log, kg), "load")
    out = []
    for name, gc in (("serpentine", dyn.serpentine(load, 40)), ("greedy, eight each", dyn.greedy(load, T.components(spark, 40), per_component=8)), ("ring", dyn.random_placement(load, T.components(spark, 40)))):
        gc = T.saved(gc.select("group", "component"), "placed")
        held = gc.join(load, "group").groupBy("component").agg(F.sum("load").alias("load"))
        out.append((name, measures.component_imbalance(held, T.components(spark, 40)).first()["imbalance"], round(measures.fanout(bip, kg).first()["fanout"], 6), round(measures.fanout(bip, kg, gc).first()["fanout"], 6)))
    return rows(spark, out, "placement string, imbalance double, group_fanout double, component_fanout double")


@query()
def w12_fanout_decay_repair(spark, d):
    """A table fitted on old queries, judged on later ones, then repaired by one warm update; how much moved."""
    old = T.saved(T.cust_part(spark, d, until=CUT), "old")
    new = T.saved(T.cust_part(spark, d, until="2000-07-01"), "new")
    keys = Q.parts(spark, d)
    kg = optimise(old, keys, 40, Fanout(p=0.5), 4, min_gain=1e-6)
    fixed = StaticLevel(Fanout(p=0.5), StaticConfig(40, max_iter=1, min_gain=1e-6, participation=0.5, max_moved_fraction=0.02)).update(kg, new, keys)
    out = [("old queries", measures.fanout(old, kg).first()["fanout"], 0.0), ("new queries, frozen", measures.fanout(new, kg).first()["fanout"], 0.0), ("new queries, repaired", measures.fanout(new, fixed).first()["fanout"], measures.churn(kg, fixed).first()["churn"])]
    return rows(spark, [(a, round(b, 6), c) for a, b, c in out], "state string, fanout double, moved double")


@query()
def w14_store_model(spark, d):
    """Modelled latency and CPU of a store before and after."""
    _, bip = friend_fetch(spark, d)
    keys = bip.select(F.col("record").alias("key")).distinct()
    best = levels(bip, keys, (2, 2, 2, 5), Fanout(p=0.5), min_gain=1e-6)[-1]
    out = []
    for name, kg in (("hash", keys.select("key", hash_group(F.col("key"), 40).alias("group"))), ("optimised", best)):
        s, c = simulators.latency_summary(simulators.query_latency(bip, kg, T.latency_sample(spark, d))).first(), simulators.modelled_cpu(bip, kg).first()
        out.append((name, s["mean_latency"], c["calls"], c["cpu"]))
    return rows(spark, out, "placement string, mean_latency double, calls long, cpu double")


@query(f"""WITH {Q.CP}, f AS (SELECT query, CAST(count(DISTINCT {Q.H('7', 'record')} % 40) AS INTEGER) AS fanout FROM cp WHERE record IS NOT NULL GROUP BY query)
SELECT fanout, count(*) AS queries, round(1 - power(0.99, fanout), 6) AS delay_probability FROM f GROUP BY fanout""")
def w15_delay_prob(spark, d):
    """Chance that a customer's parts, hashed to 40 servers of which one call in a hundred is slow, meet a slow call; by fanout."""
    bip = T.cust_part(spark, d).where("record is not null")
    kg = bip.select(F.col("record").alias("key")).distinct().withColumn("group", hash_group(F.col("key"), 40))
    return measures.delay_probability(bip, kg, 0.01).select(F.col("fanout").cast("int").alias("fanout"), "queries", "delay_probability")


@query()
def w16_weekly_rebalance(spark, d):
    """All weeks of loads, three replicas decided each by itself; moves and balance of threshold-triggered shifts with memory."""
    loads = T.saved(dyn.group_load(T.weekly_part_load(spark, d), initial.random_balanced(Q.parts(spark, d), 320), by=("week",)), "loads")
    first = loads.agg(F.min("week")).first()[0]
    total = float(loads.where(F.col("week") == first).agg(F.sum("load")).first()[0])
    groups = spark.range(320).select(F.col("id").cast("int").alias("group"))
    start = None
    for replica in range(3):
        one = ring.rendezvous(groups, T.components(spark, 40), "group", f"17:{replica}").withColumn("replica", F.lit(replica))
        start = one if start is None else start.unionByName(one)
    comps = T.components(spark, 40, [max(1, round(total / 40))] * 40)
    out = dyn.replay(loads.withColumnRenamed("week", "window"), T.saved(start, "placed"), comps, theta=0.2, move_cost=0.02)
    return out.select("replica", F.col("step").alias("week"), "moved_groups", measures.r6(F.col("imbalance")).alias("imbalance"))


def _sql_moved(how: str, old: str, new: str, of: str) -> str:
    return f"SELECT '{how}' AS change, '{of}' AS method, round(avg(CASE WHEN x.component <> y.component THEN 1.0 ELSE 0.0 END), 6) AS moved_share FROM {old} x JOIN {new} y USING (id)"


def _sql_owner(arc: str) -> str:
    return f"(SELECT c_custkey AS id, component FROM customer JOIN {arc} ON {Q.H('17', 'c_custkey')} >= lo AND {Q.H('17', 'c_custkey')} < hi)"


def _sql_winner(comps: str) -> str:
    score = f"weight / -ln(({Q.H('17', "i || '@' || component")} + 1) / CAST(1152921504606846977 AS DOUBLE))"
    return f"(SELECT id, component FROM (SELECT i AS id, component, row_number() OVER (PARTITION BY i ORDER BY {score} DESC, component) AS r FROM range(1000) t(i), {comps} WHERE weight > 0) WHERE r = 1)"


@query(f"""WITH {Q.SUP}, lost AS (SELECT component, CASE WHEN component = 3 THEN 0 ELSE weight END AS weight FROM sup), half AS (SELECT component, CASE WHEN component = 5 THEN greatest(1, weight // 2) ELSE weight END AS weight FROM sup),
{Q.sql_ring('sup', 'r0')}, {Q.sql_ring('lost', 'r1')}, {Q.sql_ring('half', 'r2')}
{' UNION ALL '.join(_sql_moved(name, _sql_owner('r0'), _sql_owner(r), 'ring, users') + ' UNION ALL ' + _sql_moved(name, _sql_winner('sup'), _sql_winner(c), 'rendezvous, groups') for name, r, c in (('failure', 'r1', 'lost'), ('half weight', 'r2', 'half')))}""")
def w17_ring_change(spark, d):
    """Users on the ring and groups by rendezvous, re-routed when a component fails or another's weight halves; all suppliers."""
    comps = T.supplier_components(spark, d)
    lost = comps.withColumn("online", F.col("component") != 3)
    half = comps.withColumn("weight", F.when(F.col("component") == 5, F.greatest(F.lit(1), F.expr("weight div 2"))).otherwise(F.col("weight")))
    users, groups = Q.customers(spark, d), spark.range(1000).select(F.col("id").cast("int").alias("group"))
    out = None
    for name, changed in (("failure", lost), ("half weight", half)):
        for method, how in (("ring, users", lambda c: ring.ring_lookup(users, ring.build_ring(c)).select(F.col("key").alias("group"), "component")), ("rendezvous, groups", lambda c: ring.rendezvous(groups, c, "group"))):
            one = measures.placement_churn(how(comps), how(changed)).select(F.lit(name).alias("change"), F.lit(method).alias("method"), "moved_share")
            out = one if out is None else out.unionByName(one)
    return out


@query()
def two_level_ratios(spark, d):
    """Both levels composed, with 1, 4 and 8 groups for each of 40 components: balance of load and fanout of groups and of components, and again after loads have changed."""
    bip = T.saved(T.order_part(spark, d), "edges")
    log = T.load(spark, d, "lineitem").select(F.col("l_partkey").alias("key"), T.money(F.col("l_quantity")).alias("load"))
    later = T.load(spark, d, "lineitem").select(F.col("l_partkey").alias("key"), T.money(F.col("l_extendedprice") / 1000).alias("load"))
    out, objective = [], Fanout(p=0.5)  # one graph, packed once
    for ratio, factors in ((1, (2, 2, 2, 5)), (4, (2, 2, 2, 5, 4)), (8, (2, 2, 2, 5, 8))):
        both = TwoLevel(objective, T.components(spark, 40), ratio, {"max_iter": 2, "participation": 0.8, "min_gain": 1e-6}).fit(bip, Q.parts(spark, d), log, factors)
        new = T.saved(dyn.group_load(later, both.key_group), "load")
        for state in ("old loads", "new loads", "new loads, shifted"):
            load = dyn.group_load(log, both.key_group) if state == "old loads" else new
            moved = 0
            if state.endswith("shifted"):
                total = float(new.agg(F.sum("load")).first()[0])
                moved = both.shift(new, T.components(spark, 40, [max(1, round(total / 40))] * 40), theta=0.02).count()
            held = both.group_component.join(load, "group").groupBy("component").agg(F.sum("load").alias("load"))
            out.append((ratio, state, measures.component_imbalance(held, T.components(spark, 40)).first()["imbalance"], moved, round(measures.fanout(bip, both.key_group).first()["fanout"], 6), round(measures.fanout(bip, both.key_group, both.group_component).first()["fanout"], 6)))
    return rows(spark, out, "ratio int, state string, imbalance double, moved_groups int, group_fanout double, component_fanout double")


@query()
def w19_failure_spike(spark, d):
    """Copies of records over clusters and the extra misses after one loses its caches, for grouped and for random users."""
    edges, keys = T.saved(T.doc_friend(spark, d), "edges"), Q.docs(spark, d)
    gc = groups_to_components(spark, 16, 4)
    out = []
    for name, kg in (("random", initial.random_balanced(keys, 16)), ("grouped", optimise(edges, keys, 16, EdgeCut(), 5))):
        trace = T.saved(simulators.routed_trace(T.trace_docs(spark, d), kg, gc, 16), "trace")
        spread, lost = measures.record_spread(trace).first(), simulators.failure_spike(trace, 1, "2024-01-16 00:00:00", "2024-01-17 00:00:00").first()
        out.append((name, spread["mean_spread"], lost["accesses"], lost["usual_misses"], lost["misses_after_loss"]))
    return rows(spark, out, "users string, mean_spread double, accesses long, usual_misses long, misses_after_loss long")


@query()
def w20_update_effect(spark, d):
    """Miss rates by day around a weekly update, with a warm and with a cold new table."""
    edges, keys = T.saved(T.doc_friend(spark, d), "edges"), Q.docs(spark, d)
    gc = groups_to_components(spark, 16, 4)
    old = optimise(edges, keys, 16, EdgeCut(), 4)
    warm = StaticLevel(EdgeCut(), StaticConfig(16, max_iter=1, participation=0.5, max_moved_fraction=0.02)).update(old, edges, keys)
    cold = optimise(edges, keys, 16, EdgeCut(), 4, 0.4)
    before = simulators.routed_trace(T.trace_docs(spark, d), old, gc, 16).where("ts < timestamp_ntz '2024-01-16 00:00:00'")
    out = None
    for name, new in (("warm", warm), ("cold", cold)):
        after = simulators.routed_trace(T.trace_docs(spark, d), new, gc, 16).where("ts >= timestamp_ntz '2024-01-16 00:00:00'")
        series = simulators.miss_rates(simulators.miss_infinite(before.unionByName(after)).withColumn("day", F.to_date("ts")).where("day between date'2024-01-13' and date'2024-01-19'"), "day").withColumn("update", F.lit(name))
        out = series if out is None else out.unionByName(series)
    return out


@query()
def one_level_assignment(spark, d):
    """Ratio 1: objects straight to components. Every change of balance would need a new run."""
    bip = T.saved(T.order_part(spark, d), "edges")
    kg = optimise(bip, Q.parts(spark, d), 40, Fanout(p=0.5), 4, min_gain=1e-6)
    return measures.fanout(bip, kg).select(measures.r6(F.col("fanout")).alias("fanout"), "max_fanout", "queries").join(measures.group_imbalance(kg), F.lit(True))
