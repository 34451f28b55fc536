"""Stand-ins for production hardware: caches and parallel calls. All of them are models and say so in their names."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from twotier.functions.hashing import hash_group, unit_hash
from twotier.operators.measures import r6, running_counts, touched


def routed_trace(trace: DataFrame, key_group: DataFrame, group_component: DataFrame, n_groups: int) -> DataFrame:
    """``trace(ts, user, record, bytes, seq)`` with the cluster that serves each user."""
    from twotier.operators.lookup import lookup

    users = lookup(trace.select(F.col("user").alias("key")).distinct(), key_group, group_component, n_groups)
    return trace.join(users.select(F.col("key").alias("user"), F.col("component").alias("cluster")), "user")


def miss_infinite(trace: DataFrame) -> DataFrame:
    """``trace`` with ``miss``: the first access of a record at a cluster."""
    order = Window.partitionBy("cluster", "record").orderBy("ts", "seq")
    return trace.withColumn("miss", F.row_number().over(order) == 1)


def miss_ttl(trace: DataFrame, seconds: int) -> DataFrame:
    """A record leaves the cache if it is not read for ``seconds``."""
    order = Window.partitionBy("cluster", "record").orderBy("ts", "seq")
    seconds_since = F.unix_timestamp(F.col("ts").cast("timestamp")) - F.unix_timestamp(F.lag("ts").over(order).cast("timestamp"))
    return trace.withColumn("miss", F.coalesce(seconds_since > seconds, F.lit(True)))


def miss_lru(trace: DataFrame, capacity: int, shards: int = 1) -> DataFrame:
    """``cluster, record, ts, seq, miss``: a record hits if fewer than ``capacity`` others were read at its server since its last access.

    A cluster's cache is made of ``shards`` servers, each of ``capacity`` records, dealt by a hash of the record; a
    task replays one server, counting distinct records with a binary indexed tree.
    """

    def replay(rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values(["ts", "seq"])
        n = len(rows)
        tree = [0] * (n + 1)

        def add(i: int, d: int) -> None:
            i += 1
            while i <= n:
                tree[i] += d
                i += i & -i

        def upto(i: int) -> int:
            s = 0
            while i > 0:
                s += tree[i]
                i -= i & -i
            return s

        last: dict = {}
        miss = []
        for i, record in enumerate(rows["record"]):
            p = last.get(record)
            if p is None:
                miss.append(True)
            else:
                miss.append(upto(i) - upto(p + 1) >= capacity)
                add(p, -1)
            add(i, 1)
            last[record] = i
        return rows[["cluster", "record", "ts", "seq"]].assign(miss=miss)

    rows = trace.withColumn("shard", hash_group(F.col("record"), shards, "53"))
    kinds = dict(trace.dtypes)
    return rows.groupBy("cluster", "shard").applyInPandas(replay, f"cluster {kinds['cluster']}, record {kinds['record']}, ts {kinds['ts']}, seq long, miss boolean")


def sampled_lru(trace: DataFrame, capacity: int, share: float) -> DataFrame:
    """A smaller model of the same cache: a share of the records by hash, and that share of the capacity."""
    return miss_lru(trace.where(unit_hash(F.col("record"), "41") < share), max(1, round(capacity * share)))


def miss_rates(rows: DataFrame, *by: str) -> DataFrame:
    return rows.groupBy(*by).agg(F.count(F.lit(1)).alias("accesses"), F.count_if("miss").alias("misses"), r6(F.avg(F.col("miss").cast("int"))).alias("miss_rate"))


def working_set(trace: DataFrame) -> DataFrame:
    """``cluster, day, records, bytes``: the distinct records that a cluster has read in a day."""
    once = trace.select("cluster", F.to_date("ts").alias("day"), "record", "bytes").dropDuplicates(["cluster", "day", "record"])
    return once.groupBy("cluster", "day").agg(F.count(F.lit(1)).alias("records"), F.sum("bytes").alias("bytes"))


def working_set_approx(trace: DataFrame, deviation: float = 0.02) -> DataFrame:
    """Distinct records by sketch, for traces where exact sets are too large to shuffle."""
    return trace.groupBy("cluster", F.to_date("ts").alias("day")).agg(F.approx_count_distinct("record", deviation).alias("records"))


def modelled_idle(rates: DataFrame, hit_cost: float = 1.0, miss_cost: float = 5.0, capacity: float = 10.0) -> DataFrame:
    """A model, not an observation: idle share if a hit and a miss cost so much of a capacity an access."""
    used = ((F.col("accesses") - F.col("misses")) * hit_cost + F.col("misses") * miss_cost) / (F.col("accesses") * capacity)
    return rates.withColumn("idle", r6(1 - used))


def failure_spike(trace: DataFrame, cluster: int, at: str, window: str) -> DataFrame:
    """Misses of a cluster in the window after its caches were lost, against those it would have had."""
    def count(rows: DataFrame) -> DataFrame:
        return miss_infinite(rows).where((F.col("ts") >= F.lit(at)) & (F.col("ts") < F.lit(window))).where(F.col("cluster").isin(str(cluster), f"{cluster}*")).agg(F.count_if("miss").alias("m"), F.count(F.lit(1)).alias("n"))

    typed = trace.withColumn("cluster", F.col("cluster").cast("string"))
    lost = typed.withColumn("cluster", F.when((F.col("cluster") == str(cluster)) & (F.col("ts") >= F.lit(at)), F.lit(f"{cluster}*")).otherwise(F.col("cluster")))
    usual = count(typed).select(F.col("m").alias("usual_misses"), F.col("n").alias("accesses"))
    after = count(lost).select(F.col("m").alias("misses_after_loss"))
    return usual.join(after, F.lit(True)).select("accesses", "usual_misses", "misses_after_loss", (F.col("misses_after_loss") - F.col("usual_misses")).alias("extra_misses"))


def query_latency(bip: DataFrame, key_group: DataFrame, sample: DataFrame, parallel: bool = True, cores: int = 8, per_record: float = 0.02, gc: DataFrame | None = None, quantiles: int = 1000) -> DataFrame:
    """``query, fanout, latency``: the slowest of a query's calls, in units of the mean single call.

    Each (query, server) draws a call from the sample's quantiles by a stable hash and adds its service time: records in
    rounds of ``cores``, or one after another where a server works serially.
    """
    grid = [(i + 0.5) / quantiles for i in range(quantiles)]
    mean = sample.agg(F.percentile("value", F.array(*[F.lit(g) for g in grid])).alias("q"), F.avg("value").alias("mean"))
    calls = touched(bip, key_group, gc)
    pick = F.floor(unit_hash(F.concat_ws("#", F.col("query").cast("string"), F.col("place").cast("string")), "43") * quantiles).cast("int") + 1
    service = F.ceil(F.col("n") / cores) if parallel else F.col("n")
    rows = calls.join(F.broadcast(mean), F.lit(True)).select("query", (F.element_at("q", pick) / F.col("mean") + service * per_record).alias("call"))
    return rows.groupBy("query").agg(F.count(F.lit(1)).alias("fanout"), F.max("call").alias("latency"))


def latency_summary(latencies: DataFrame, exact: bool = True) -> DataFrame:
    """Exact percentiles keep every distinct value in one buffer; without ``exact`` they come from sketches of fixed size."""

    def at(share: float):
        return r6(F.percentile("latency", F.lit(share)) if exact else F.percentile_approx("latency", F.lit(share), F.lit(10_000)))

    return latencies.agg(r6(F.avg("latency")).alias("mean_latency"), at(0.5).alias("median"), at(0.75).alias("p75"), at(0.99).alias("p99"), r6(F.avg("fanout")).alias("fanout"))


def latency_cdf(latencies: DataFrame, step: float) -> DataFrame:
    """``latency, queries, share``: queries by steps of latency and the share up to and with each step."""
    counts = latencies.groupBy((F.floor(F.col("latency") / step) * step).alias("latency")).agg(F.count(F.lit(1)).alias("n"))
    return running_counts(counts, "latency").select("latency", F.col("n").alias("queries"), r6(F.col("upto") / F.col("total")).alias("share"))


def modelled_cpu(bip: DataFrame, key_group: DataFrame, per_call: float = 1.0, per_record: float = 0.1) -> DataFrame:
    """A model: storage CPU of all queries as calls and records times their costs."""
    calls = touched(bip, key_group)
    return calls.agg(F.count(F.lit(1)).alias("calls"), F.sum("n").alias("records"), r6(F.count(F.lit(1)) * per_call + F.sum("n") * per_record).alias("cpu"))
