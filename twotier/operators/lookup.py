"""Two-step lookup: key to group, group to component."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from twotier.functions.hashing import missing_group


def lookup(keys: DataFrame, key_group: DataFrame, group_component: DataFrame, n_groups: int) -> DataFrame:
    """``key, group, component, known``; a key that the table lacks has the group of the missing-key rule.

    The table of groups is small by construction and left to the planner to broadcast. A group that is on no component
    gives a null one, so no key is lost.
    """
    found = keys.join(key_group.select("key", F.col("group").alias("g")), "key", "left")
    rows = found.select("key", F.coalesce("g", missing_group(F.col("key"), n_groups)).alias("group"), F.col("g").isNotNull().alias("known"))
    return rows.join(group_component.select("group", "component"), "group", "left").select("key", "group", "component", "known")


def lookup_one(key, key_group: DataFrame, group_component: DataFrame, n_groups: int) -> int | None:
    """One key; on a bucketed table the equality reads one bucket."""
    spark = key_group.sparkSession
    row = key_group.where(F.col("key") == key).select("group").first()
    group = row["group"] if row else spark.range(1).select(missing_group(F.lit(key), n_groups).alias("g")).first()["g"]
    found = group_component.where(F.col("group") == group).select("component").first()
    return found["component"] if found else None


def register_views(key_group: DataFrame, group_component: DataFrame) -> None:
    key_group.createOrReplaceTempView("key_group")
    group_component.createOrReplaceTempView("group_component")


def check_collocation(key_group: DataFrame, group_component: DataFrame) -> bool:
    """Whether all objects of a group share one component."""
    per = key_group.join(group_component, "group").groupBy("group").agg(F.count_distinct("component").alias("n"))
    return per.where("n <> 1").isEmpty()
