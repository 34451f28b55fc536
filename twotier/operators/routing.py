"""Request routing with sticky group tags."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from twotier.functions.columns import bounded
from twotier.functions.hashing import RING, missing_group
from twotier.operators.measures import r6
from twotier.operators.ring import ring_lookup


def route(requests: DataFrame, ring: DataFrame) -> DataFrame:
    """Requests with a ``tag`` go by it, with no look into the table; the others consistently by their own id (``request``)."""
    tagged = ring_lookup(requests.where("tag is not null"), ring, "tag")
    return tagged.unionByName(route_anonymous(requests.where("tag is null"), ring))


def route_anonymous(requests: DataFrame, ring: DataFrame, attribute: str = "request") -> DataFrame:
    """Random but repeatable, in proportion to the ring's weights."""
    return ring_lookup(requests, ring, attribute, RING)


def newest_group(requests: DataFrame, versions: DataFrame, n_groups: int) -> DataFrame:
    """``requests`` with ``newest``, the group of the user in the last table published by then.

    ``versions(version, valid_from, key, group)``; the validity times, a row for each published version, are compared as
    one small table. Before the first version, and without a user, the missing-key rule decides.
    """
    times = bounded(versions.select("version", "valid_from").distinct(), 100_000, "versions")
    span = times.withColumn("valid_to", F.lead("valid_from").over(Window.orderBy("valid_from")))
    dated = requests.join(F.broadcast(span), (F.col("ts") >= F.col("valid_from")) & (F.col("valid_to").isNull() | (F.col("ts") < F.col("valid_to"))), "left")
    tables = versions.select(F.col("version").alias("v"), F.col("key").alias("k"), F.col("group").alias("g"))
    rows = dated.join(tables, (F.col("version") == F.col("v")) & (F.col("user") == F.col("k")), "left")
    return rows.withColumn("newest", F.coalesce("g", missing_group(F.col("user"), n_groups))).drop("valid_from", "valid_to", "version", "v", "k", "g")


def sticky_by_hour(requests: DataFrame) -> DataFrame:
    """``requests(request, ts, user, newest)`` with ``tag``, ``fetched`` and ``refresh``, if a user's first request of each clock hour fetches the group: a tag is never older than an hour. A null user is a stranger each time."""
    order = Window.partitionBy("user", F.when(F.col("user").isNull(), F.col("request")), F.date_trunc("hour", "ts")).orderBy("ts", "request")
    rows = requests.withColumn("refresh", F.row_number().over(order) == 1)
    so_far = order.rowsBetween(Window.unboundedPreceding, 0)
    return rows.withColumns({"tag": F.first("newest").over(so_far), "fetched": F.first("ts").over(so_far)})


def sticky_exact(requests: DataFrame, ttl_seconds: int = 3600) -> DataFrame:
    """The same with a tag fetched whenever the one at hand has reached ``ttl_seconds``; one user's requests in order, each with its state only. A null user is a stranger each time."""
    import pandas as pd

    def follow(_, rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values(["ts", "request"])
        tag, at, tags, times, fresh = None, None, [], [], []
        for ts, newest in zip(rows["ts"], rows["newest"], strict=True):
            refresh = at is None or (ts - at).total_seconds() >= ttl_seconds
            if refresh:
                tag, at = newest, ts
            tags.append(tag)
            times.append(at)
            fresh.append(refresh)
        return rows.assign(tag=tags, fetched=times, refresh=fresh)

    schema = ", ".join(f"`{c}` {t}" for c, t in requests.dtypes) + ", tag int, fetched timestamp_ntz, refresh boolean"
    return requests.groupBy("user", F.when(F.col("user").isNull(), F.col("request"))).applyInPandas(follow, schema)


def issue_tags(requests: DataFrame, key_group: DataFrame | None, ring: DataFrame, n_groups: int) -> DataFrame:
    """``requests`` with ``component``, ``served`` and ``issued``: a request without a tag is served at a random cluster, which looks up the user and issues a tag.

    ``issued`` is the group that goes back to the client (null: none). The table's groups come with ``key_group``; the
    missing-key rule tells those of users it lacks. While the table is out (``key_group`` is None), tags that clients
    hold still route, nothing new is issued, and the others go on being served at random.
    """
    routed = route(requests, ring).withColumn("served", F.when(F.col("tag").isNotNull(), F.lit("tag")).otherwise(F.lit("random")))
    if key_group is None:
        return routed.withColumn("issued", F.lit(None).cast("int"))
    table = key_group.select(F.col("key").alias("_k"), F.col("group").alias("_g"))
    found = routed.join(table, F.col("user") == F.col("_k"), "left")
    group = F.when(F.col("user").isNotNull(), F.coalesce("_g", missing_group(F.col("user"), n_groups)))
    return found.withColumn("issued", F.when(F.col("tag").isNull(), group)).drop("_k", "_g")


def tag_coverage(requests: DataFrame) -> DataFrame:
    return requests.agg(F.count(F.lit(1)).alias("requests"), F.count("tag").alias("tagged"), r6(F.count("tag") / F.count(F.lit(1))).alias("coverage"))


def stale_share(requests: DataFrame) -> DataFrame:
    """Tags that differ from the newest table, and their age."""
    tagged = requests.where("tag is not null")
    age = F.expr("timestampdiff(SECOND, fetched, ts)")
    return tagged.agg(F.count(F.lit(1)).alias("tagged"), F.count_if(F.col("tag") != F.col("newest")).alias("stale"), r6(F.avg((F.col("tag") != F.col("newest")).cast("int"))).alias("stale_share"), F.max(age).alias("max_age"), F.count_if("refresh").alias("refreshes"))
