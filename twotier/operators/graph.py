"""Graphs from logs, rules and friendships."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from twotier.functions.hashing import unit_hash
from twotier.operators import pairs
from twotier.sources.tables import saved


def bipartite_from_log(log: DataFrame, query: str, record: str, since: Column | None = None) -> DataFrame:
    """``query, record``: an edge for each record that a query has read."""
    rows = log.where(since) if since is not None else log
    return rows.select(F.col(query).alias("query"), F.col(record).alias("record")).where("query is not null and record is not null").distinct()


#: Records that a rule holds together, edges that a task should make, and records up to which a rule is broadcast.
RULE_BLOCK, RULE_EDGES, RULE_BROADCAST = 4096, 20_000_000, 4_000_000


def bipartite_from_rule(queries: DataFrame, rule: DataFrame) -> DataFrame:
    """Edges from knowledge of what a kind of query needs: ``queries(query, kind)``, ``rule(kind, record)``.

    The edges grow with queries times records, so they are not shuffled: queries and records are made distinct first, and
    a query of one kind meets each record once. Only queries of several kinds can make an edge twice.
    """
    named = rule.where("kind is not null").select("kind", F.struct("record").alias("r"))
    asks, gives = queries.where("kind is not null").groupBy("kind").agg(F.count(F.lit(1)).alias("n")), named.groupBy("kind").agg(F.count(F.lit(1)).alias("m"))
    edges = asks.join(gives, "kind").agg(F.sum(F.col("n").cast("double") * F.col("m"))).first()[0] or 0
    size = named.count()
    blocks = named.groupBy("kind", F.pmod(F.xxhash64("r.record"), F.lit(size // RULE_BLOCK + 1)).alias("block")).agg(F.collect_set("r").alias("records")).drop("block")
    blocks = F.broadcast(blocks) if size <= RULE_BROADCAST else blocks
    tasks = max(queries.sparkSession.sparkContext.defaultParallelism, min(20_000, int(edges // RULE_EDGES)))
    asked = queries.where("kind is not null").repartition(tasks, "query").groupBy("query").agg(F.collect_set("kind").alias("kinds"))
    one = asked.where(F.size("kinds") == 1).select("query", F.col("kinds")[0].alias("kind"))
    more = asked.where(F.size("kinds") > 1).select("query", F.explode("kinds").alias("kind"))
    once, again = (x.join(blocks, "kind").select("query", F.inline("records")) for x in (one, more))
    return once.unionByName(again.distinct())


def unipartite(pairs: DataFrame) -> DataFrame:
    """Undirected edges ``src < dst, w``; loops go, parallel edges add up."""
    rows = pairs.where("src <> dst").select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst"), F.col("w") if "w" in pairs.columns else F.lit(1).cast("long").alias("w"))
    return rows.groupBy("src", "dst").agg(F.sum("w").alias("w"))


def symmetric(edges: DataFrame) -> DataFrame:
    return edges.select("src", "dst", "w").unionByName(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w"))


def neighbour_queries(edges: DataFrame) -> DataFrame:
    """Each object asks for the records of its neighbours."""
    return symmetric(edges).select(F.col("src").alias("query"), F.col("dst").alias("record"))


#: Members of one group that a task pairs at once.
PAIR_BLOCK = 2048


def _dealt(rows: DataFrame, group: str, member: str) -> DataFrame:
    """``group, _lo, _hi, _p, member``: the members of each two parts of a group, in which part ``_p`` they are."""
    large = rows.groupBy(group).agg(F.count(F.lit(1)).alias("_n")).where(F.col("_n") > PAIR_BLOCK).select(group, F.expr(f"cast((_n + {PAIR_BLOCK - 1}) div {PAIR_BLOCK} as int)").alias("_parts"))
    dealt = rows.select(group, member).join(large, group, "left").withColumn("_parts", F.coalesce("_parts", F.lit(1)))
    dealt = dealt.withColumn("_part", F.pmod(F.xxhash64(member), F.col("_parts")).cast("int")).withColumn("_other", F.explode(F.expr("sequence(0, _parts - 1)")))
    return dealt.select(group, F.least("_part", "_other").alias("_lo"), F.greatest("_part", "_other").alias("_hi"), F.col("_part").alias("_p"), member)


def pairs_within(rows: DataFrame, group: str, member: str) -> DataFrame:
    """``src < dst`` of every two distinct members of a group (``rows`` has each once), a row for each group that holds both.

    The pairs grow with the square of a group, and all of them are asked for; a large group is dealt into parts, and two
    parts at a time meet in a task, so none has to pair more than ``2 * PAIR_BLOCK`` members.
    """
    one = _dealt(rows, group, member).withColumnRenamed(member, "src")
    two = one.select(group, "_lo", "_hi", F.col("_p").alias("_q"), F.col("src").alias("dst"))
    return one.join(two, [group, "_lo", "_hi"]).where("src < dst and (_lo = _hi or _p <> _q)").select("src", "dst")


def co_access_graph(bip: DataFrame, min_shared: int = 1, max_degree: int | None = None) -> DataFrame:
    """Records joined by the number of queries that read both. ``max_degree`` leaves out queries of more records, whose pairs grow with its square; without it all take part."""
    if max_degree:
        bip = bip.join(bip.groupBy("query").count().where(F.col("count") <= max_degree).select("query"), "query", "left_semi")
    if (kind := dict(bip.dtypes)["record"]) in ("int", "bigint"):
        rows = saved(bip.where("query is not null and record is not null").select(F.col("query").alias("group"), F.col("record").alias("member")), "members")  # read three times
        n, made = rows.groupBy("group").agg(F.count(F.lit(1)).alias("n")).agg(F.coalesce(F.sum("n"), F.lit(0)), F.coalesce(F.sum(F.expr("n * (n - 1) div 2")), F.lit(0))).first()
        return pairs.counted(_dealt(rows, "group", "member"), n, made, min_shared, kind)
    return pairs_within(bip, "query", "record").groupBy("src", "dst").agg(F.count(F.lit(1)).alias("w")).where(F.col("w") >= min_shared)


def collapse_queries(bip: DataFrame) -> DataFrame:
    """Queries with equal record sets as one: ``query`` (the smallest), ``qw`` (how many) and ``records``."""
    sets = bip.groupBy("query").agg(F.array_sort(F.collect_set("record")).alias("records"))
    return sets.groupBy("records").agg(F.min("query").alias("query"), F.count(F.lit(1)).alias("qw")).select("query", "qw", "records")


def subgraph(edges: DataFrame, keys: DataFrame) -> DataFrame:
    """Edges with both ends among ``keys``."""
    k = keys.select("key")
    return edges.join(k.withColumnRenamed("key", "src"), "src", "left_semi").join(k.withColumnRenamed("key", "dst"), "dst", "left_semi")


def sample_queries(bip: DataFrame, share: float, salt: str = "29") -> DataFrame:
    """The queries whose hash falls below ``share``, with all their records."""
    return bip.where(unit_hash(F.col("query"), salt) < share)


def keys_of(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("src").alias("key")).union(edges.select(F.col("dst").alias("key"))).distinct()
