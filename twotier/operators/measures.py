"""Cost and accuracy measures; each returns a small DataFrame."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from twotier.functions.hashing import missing_group
from twotier.operators.graph import symmetric


def r6(x: Column) -> Column:
    return F.round(x, 6)


def _ends(edges: DataFrame, kg: DataFrame) -> DataFrame:
    a, b = kg.select(F.col("key").alias("src"), F.col("group").alias("ga")), kg.select(F.col("key").alias("dst"), F.col("group").alias("gb"))
    return edges.join(a, "src").join(b, "dst")


def edge_locality(edges: DataFrame, kg: DataFrame, weighted: bool = False) -> DataFrame:
    w = F.col("w") if weighted else F.lit(1)
    return _ends(edges, kg).agg(r6(F.sum(F.when(F.col("ga") == F.col("gb"), w).otherwise(0)) / F.sum(w)).alias("locality"), F.sum(F.when(F.col("ga") != F.col("gb"), F.col("w")).otherwise(0)).alias("cut"))


def friend_share(edges: DataFrame, kg: DataFrame) -> DataFrame:
    """Over objects: mean and least share of neighbours in the own group, and the share of objects with at least half."""
    rows = _ends(symmetric(edges), kg).groupBy("src").agg(F.avg((F.col("ga") == F.col("gb")).cast("int")).alias("share"))
    return rows.agg(r6(F.avg("share")).alias("mean_share"), r6(F.min("share")).alias("min_share"), r6(F.avg((F.col("share") >= 0.5).cast("int"))).alias("half_or_more"))


def touched(bip: DataFrame, kg: DataFrame, gc: DataFrame | None = None, n_groups: int | None = None) -> DataFrame:
    """``query, place, n``: records of each query in each group, or in each component.

    Records that the table lacks count where the missing-key rule of ``n_groups`` puts them, or not at all without it.
    """
    if n_groups is None:
        rows = bip.join(kg.select(F.col("key").alias("record"), "group"), "record")
    else:
        rows = bip.join(kg.select(F.col("key").alias("record"), F.col("group").alias("_g")), "record", "left").withColumn("group", F.coalesce("_g", missing_group(F.col("record"), n_groups)))
    if gc is not None:
        rows = rows.join(gc.select("group", "component"), "group")
    keep = [c for c in ("qw",) if c in bip.columns]
    return rows.groupBy("query", *keep, F.col("component" if gc is not None else "group").alias("place")).agg(F.count(F.lit(1)).alias("n"))


def fanout(bip: DataFrame, kg: DataFrame, gc: DataFrame | None = None, weight: str | None = None) -> DataFrame:
    per = touched(bip, kg, gc).groupBy("query").agg(F.count(F.lit(1)).alias("f"), F.max(F.col(weight) if weight else F.lit(1)).alias("qw"))
    return per.agg((F.sum(F.col("f") * F.col("qw")) / F.sum("qw")).alias("fanout"), F.max("f").alias("max_fanout"), F.count(F.lit(1)).alias("queries"))


def fanout_histogram(bip: DataFrame, kg: DataFrame, gc: DataFrame | None = None) -> DataFrame:
    return touched(bip, kg, gc).groupBy("query").agg(F.count(F.lit(1)).alias("fanout")).groupBy("fanout").agg(F.count(F.lit(1)).alias("queries"))


def max_subrequest(bip: DataFrame, kg: DataFrame, gc: DataFrame | None = None) -> DataFrame:
    per = touched(bip, kg, gc).groupBy("query").agg(F.max("n").alias("most"))
    return per.agg(r6(F.avg("most")).alias("mean_max_subrequest"), F.max("most").alias("max_subrequest"))


def group_imbalance(kg: DataFrame) -> DataFrame:
    sizes = kg.groupBy("group").agg(F.count(F.lit(1)).alias("size"))
    return sizes.agg(r6(F.max("size") / F.avg("size") - 1).alias("imbalance"), F.max("size").alias("largest"), F.min("size").alias("smallest"), F.count(F.lit(1)).alias("groups"))


def component_imbalance(load: DataFrame, desired: DataFrame) -> DataFrame:
    """``load(component, load)`` against ``desired(component, weight)``: largest relative load over the mean, less one."""
    rows = desired.join(load, "component", "left").select((F.coalesce(F.col("load").cast("double"), F.lit(0.0)) / F.col("weight")).alias("r"))
    return rows.agg(r6(F.max("r") / F.avg("r") - 1).alias("imbalance"), r6(F.stddev_pop("r") / F.avg("r")).alias("relative_deviation"))


def churn(old: DataFrame, new: DataFrame) -> DataFrame:
    rows = old.select("key", F.col("group").alias("a")).join(new.select("key", F.col("group").alias("b")), "key", "full_outer")
    both = F.col("a").isNotNull() & F.col("b").isNotNull()
    return rows.agg(F.count_if(both).alias("common"), F.count_if(both & (F.col("a") != F.col("b"))).alias("moved"), F.count_if(F.col("a").isNull()).alias("added"), F.count_if(F.col("b").isNull()).alias("removed")).withColumn("churn", r6(F.col("moved") / F.col("common")))


def placement_churn(old: DataFrame, new: DataFrame, load: DataFrame | None = None) -> DataFrame:
    """Groups that changed component, and their load (``group, load``)."""
    rows = old.select("group", F.col("component").alias("a")).join(new.select("group", F.col("component").alias("b")), "group")
    if load is not None:
        rows = rows.join(load, "group", "left")
    moved = F.col("a") != F.col("b")
    out = [F.count_if(moved).alias("moved_groups"), r6(F.avg(moved.cast("int"))).alias("moved_share")]
    return rows.agg(*out, *([F.coalesce(F.sum(F.when(moved, F.col("load"))), F.lit(0)).alias("moved_load")] if load is not None else []))


def delay_probability(bip: DataFrame, kg: DataFrame, p: float) -> DataFrame:
    """Chance that a query meets a slow server, by fanout and over all queries."""
    per = touched(bip, kg).groupBy("query").agg(F.count(F.lit(1)).alias("f"))
    return per.groupBy(F.col("f").alias("fanout")).agg(F.count(F.lit(1)).alias("queries")).withColumn("delay_probability", r6(1 - F.pow(F.lit(1 - p), F.col("fanout"))))


def max_of_k_cdf(samples: DataFrame, k: int) -> DataFrame:
    """``value, f1, fk``: the empirical distribution and that of the largest of k independent draws.

    Values are counted first and dealt into ranges at approximate quantiles; the totals of these few ranges give each its
    offset, so no task orders all values.
    """
    counts = running_counts(samples.groupBy("value").agg(F.count(F.lit(1)).alias("n")), "value")
    share = F.col("upto") / F.col("total")
    return counts.select("value", r6(share).alias("f1"), r6(F.pow(share, F.lit(k))).alias("fk"))


def running_counts(counts: DataFrame, value: str, ranges: int = 64) -> DataFrame:
    """``counts(value, n)`` with ``upto``, the sum of ``n`` up to and with the value, and ``total``."""
    marks = F.percentile_approx(value, F.array(*[F.lit((i + 1) / ranges) for i in range(ranges - 1)]), F.lit(10_000))
    rows = counts.join(F.broadcast(counts.agg(marks.alias("_marks"))), F.lit(True)).withColumn("_range", F.size(F.filter("_marks", lambda m: m < F.col(value)))).drop("_marks")
    totals = rows.groupBy("_range").agg(F.sum("n").alias("_n"))
    before, every = Window.orderBy("_range").rowsBetween(Window.unboundedPreceding, -1), Window.orderBy("_range").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    offsets = totals.select("_range", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_offset"), F.sum("_n").over(every).alias("total"))
    inside = Window.partitionBy("_range").orderBy(value).rowsBetween(Window.unboundedPreceding, 0)
    return rows.withColumn("_k", F.sum("n").over(inside)).join(F.broadcast(offsets), "_range").withColumn("upto", F.col("_k") + F.col("_offset")).drop("_k", "_offset", "_range")


def step_change(series: DataFrame, x: str, y: str, at) -> DataFrame:
    """How smooth an update is: means before and from ``at`` on, their difference, and the largest difference of neighbours on each side to compare it with."""
    order = Window.orderBy(x)  # a row for each step of a series of measures
    rows = series.withColumns({"_after": F.col(x) >= F.lit(at), "_jump": F.abs(F.col(y) - F.lag(y).over(order)), "_was": F.lag(x).over(order)})
    across = F.col("_after") & (F.col("_was") < F.lit(at))
    return rows.agg(
        r6(F.avg(F.when(~F.col("_after"), F.col(y)))).alias("before"), r6(F.avg(F.when(F.col("_after"), F.col(y)))).alias("after"),
        r6(F.avg(F.when(F.col("_after"), F.col(y))) - F.avg(F.when(~F.col("_after"), F.col(y)))).alias("change"),
        r6(F.max(F.when(across, F.col("_jump")))).alias("jump_at_update"), r6(F.max(F.when(~across, F.col("_jump")))).alias("largest_usual_jump"),
    )


def two_calls(samples: DataFrame) -> DataFrame:
    """Observed slower call of consecutive disjoint pairs against the median that independence predicts."""
    pairs = samples.groupBy(F.expr("event_id div 2").alias("pair")).agg(F.max("value").alias("slow"), F.count(F.lit(1)).alias("n")).where("n = 2")
    seen = pairs.agg(F.percentile("slow", F.lit(0.5)).alias("m"), F.avg("slow").alias("a"))
    one = samples.agg(F.percentile("value", F.lit(0.5)).alias("m1"), F.percentile("value", F.sqrt(F.lit(0.5))).alias("m2"), F.avg("value").alias("a1"))
    return seen.join(F.broadcast(one)).select(r6(F.col("m1")).alias("single_median"), r6(F.col("m")).alias("pair_median"), r6(F.col("m2")).alias("expected_median"), F.round("a1", 4).alias("single_mean"), F.round("a", 4).alias("pair_mean"))


def two_call_quantiles(samples: DataFrame, quantiles: list[float]) -> DataFrame:
    """``quantile, observed, expected``: of the slower of consecutive pairs of calls, and of two independent draws of single calls (their root quantile)."""
    pairs = samples.groupBy(F.expr("event_id div 2").alias("pair")).agg(F.max("value").alias("value"), F.count(F.lit(1)).alias("n")).where("n = 2")
    spark = samples.sparkSession

    def at(values: DataFrame, wanted: list[float], name: str) -> DataFrame:
        """The smallest value with at least each share of the values up to it."""
        counts = running_counts(values.groupBy("value").agg(F.count(F.lit(1)).alias("n")), "value")
        marks = spark.createDataFrame(list(zip(quantiles, wanted, strict=True)), "quantile double, share double")
        # A mark falls to the value whose counts reach it first.
        hit = counts.join(F.broadcast(marks), (F.col("upto") >= F.ceil(F.col("share") * F.col("total"))) & (F.col("upto") - F.col("n") < F.ceil(F.col("share") * F.col("total"))))
        return hit.select("quantile", r6(F.col("value")).alias(name))

    return at(pairs, quantiles, "observed").join(at(samples, [q**0.5 for q in quantiles], "expected"), "quantile")


def friend_given_coaccess(trace: DataFrame, edges: DataFrame, n_users: int) -> DataFrame:
    """Chance that two users who read the same record are friends, and how many times that of a random pair."""
    reads = trace.select("user", "record").where("user is not null and record is not null").distinct()
    # All pairs of a record's readers are counted, not made; only friends are looked up pair by pair.
    readers = reads.groupBy("record").agg(F.count(F.lit(1)).alias("n")).where("n > 1")
    every = readers.agg(F.sum(F.expr("n * (n - 1) div 2")).alias("coaccess_pairs"))
    one, two = reads.select(F.col("user").alias("src"), "record"), reads.select(F.col("user").alias("dst"), "record")
    friends = edges.where("src < dst").select("src", "dst").join(one, "src").join(two, ["dst", "record"]).agg(F.count(F.lit(1)).alias("friend_pairs"))
    hit = every.join(F.broadcast(friends)).select("coaccess_pairs", F.when(F.col("coaccess_pairs").isNotNull(), F.col("friend_pairs")).alias("friend_pairs"))
    density = edges.agg((F.count(F.lit(1)) / F.lit(n_users * (n_users - 1) / 2)).alias("density"))
    return hit.join(F.broadcast(density)).select("coaccess_pairs", "friend_pairs", r6(F.col("friend_pairs") / F.col("coaccess_pairs")).alias("p_friend"), r6(F.col("friend_pairs") / F.col("coaccess_pairs") / F.col("density")).alias("lift"))


def slope(series: DataFrame, x: str, y: str) -> DataFrame:
    """Change a step of ``x``, absolute and relative to the first value."""
    first = F.min_by(y, x)
    return series.agg(r6(F.regr_slope(F.col(y), F.col(x))).alias("per_step"), r6(F.regr_slope(F.col(y), F.col(x)) / first).alias("relative_per_step"))


def record_spread(trace: DataFrame) -> DataFrame:
    """Clusters at which a record is read, on average and at most."""
    per = trace.groupBy("record").agg(F.count_distinct("cluster").alias("n"))
    return per.agg(r6(F.avg("n")).alias("mean_spread"), F.max("n").alias("max_spread"), F.count(F.lit(1)).alias("records"))
