"""Balanced starts of the static level."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from twotier.functions.columns import global_rank, range_join, rank_within, running_sum
from twotier.functions.hashing import INITIAL, stable_hash


def random_balanced(keys: DataFrame, n_groups: int, salt: str = INITIAL) -> DataFrame:
    """``key, group``: keys in hash order, dealt in turn, so sizes differ by one at most."""
    ranked = global_rank(keys.select("key").withColumn("h", stable_hash(F.col("key"), salt)), "h", "key")
    return ranked.select("key", (F.col("rank") % n_groups).cast("int").alias("group"))


def split_groups(assign: DataFrame, parts: int, salt: str = INITIAL) -> DataFrame:
    """Every group in ``parts`` equal ones: a group's keys in hash order, dealt in turn; group g becomes g * parts and on."""
    ranked = rank_within(assign.select("key", "group", stable_hash(F.col("key"), salt).alias("h")), "group", "h", "key")
    return ranked.select("key", (F.col("group") * parts + F.col("rank") % parts).cast("int").alias("group"))


def weight_balanced(keys: DataFrame, n_groups: int, weight: str = "weight", salt: str = INITIAL) -> DataFrame:
    """``key, group``: equal cuts of the running weight in hash order."""
    rows = running_sum(keys.withColumn("h", stable_hash(F.col("key"), salt)), "h", weight, "key")
    total = keys.agg(F.sum(weight).alias("total"))
    return rows.join(F.broadcast(total)).select("key", F.least(F.lit(n_groups - 1), F.expr(f"cast((before * {n_groups}) div total as int)")).alias("group"))


def warm_start(previous: DataFrame, keys: DataFrame, n_groups: int, salt: str = INITIAL) -> DataFrame:
    """The previous assignment without vanished keys; new keys, in hash order, fill the emptiest groups first."""
    kept = previous.join(keys.select("key"), "key", "left_semi").select("key", "group")
    new = keys.select("key").join(previous.select("key"), "key", "left_anti")
    n = keys.agg(F.count(F.lit(1)).alias("n"))
    groups = keys.sparkSession.range(n_groups).select(F.col("id").cast("int").alias("group"))
    sizes = groups.join(kept.groupBy("group").agg(F.count(F.lit(1)).alias("size")), "group", "left").join(F.broadcast(n))
    want = F.expr(f"n div {n_groups}") + (F.col("group") < F.col("n") % n_groups).cast("long")
    lacks = sizes.withColumn("lack", F.greatest(F.lit(0), want - F.coalesce("size", F.lit(0))))
    order = Window.orderBy(F.desc("lack"), "group").rowsBetween(Window.unboundedPreceding, 0)  # a row for each group
    ranges = lacks.withColumn("hi", F.sum("lack").over(order)).select((F.col("hi") - F.col("lack")).alias("lo"), "hi", "group")
    ranked = global_rank(new.withColumn("h", stable_hash(F.col("key"), salt)), "h", "key")
    return kept.unionByName(range_join(ranked, "rank", ranges, 1024).select("key", "group"))
