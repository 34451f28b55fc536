"""Order-insensitive sums, ranges and ranks as plans."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from twotier.functions.hashing import BITS


def money(x: Column) -> Column:
    """A load as decimal, so that its sum does not depend on order."""
    return x.cast("decimal(18,2)")


def bounded(df: DataFrame, most: int, what: str) -> DataFrame:
    """``df``, after a check that it has at most ``most`` rows: what is broadcast or collected must not grow with the data."""
    if df.limit(most + 1).count() > most:
        raise ValueError(f"more than {most} {what}: too many for one small table")
    return df


def global_rank(df: DataFrame, hashed: str, *ties: str, out: str = "rank", bucket_bits: int = 10) -> DataFrame:
    """``df`` with its rank from 0 by (``hashed``, ties), without sorting all rows in one task.

    The leading bits of the hash deal the rows; the counts of those buckets, a fixed number, give each its offset.
    """
    rows = df.withColumn("_bucket", F.shiftrightunsigned(hashed, BITS - bucket_bits).cast("int"))
    counts = rows.groupBy("_bucket").agg(F.count(F.lit(1)).alias("_n"))
    before = Window.orderBy("_bucket").rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.select("_bucket", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_offset"))
    inside = Window.partitionBy("_bucket").orderBy(hashed, *ties)
    ranked = rows.withColumn("_k", F.row_number().over(inside) - 1).join(F.broadcast(offsets), "_bucket")
    return ranked.withColumn(out, F.col("_k") + F.col("_offset")).drop("_bucket", "_k", "_offset")


def rank_within(df: DataFrame, by: str, hashed: str, *ties: str, out: str = "rank", bucket_bits: int = 10) -> DataFrame:
    """``df`` with its rank from 0 by (``hashed``, ties) among the rows of the same ``by``; a popular one is dealt into buckets, as in ``global_rank``."""
    rows = df.withColumn("_bucket", F.shiftrightunsigned(hashed, BITS - bucket_bits).cast("int"))
    counts = rows.groupBy(by, "_bucket").agg(F.count(F.lit(1)).alias("_n"))
    before = Window.partitionBy(by).orderBy("_bucket").rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.select(by, "_bucket", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_offset"))
    ranked = rows.withColumn("_k", F.row_number().over(Window.partitionBy(by, "_bucket").orderBy(hashed, *ties)) - 1)
    return ranked.join(offsets, [by, "_bucket"]).withColumn(out, F.col("_k") + F.col("_offset")).drop("_bucket", "_k", "_offset")


def running_sum(df: DataFrame, hashed: str, weight: str, *ties: str, out: str = "before", bucket_bits: int = 10) -> DataFrame:
    """``df`` with the sum of ``weight`` over all rows before it by (``hashed``, ties), in the same way."""
    rows = df.withColumn("_bucket", F.shiftrightunsigned(hashed, BITS - bucket_bits).cast("int"))
    sums = rows.groupBy("_bucket").agg(F.sum(weight).alias("_n"))
    before = Window.orderBy("_bucket").rowsBetween(Window.unboundedPreceding, -1)
    offsets = sums.select("_bucket", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_offset"))
    inside = Window.partitionBy("_bucket").orderBy(hashed, *ties).rowsBetween(Window.unboundedPreceding, -1)
    summed = rows.withColumn("_k", F.coalesce(F.sum(weight).over(inside), F.lit(0))).join(F.broadcast(offsets), "_bucket")
    return summed.withColumn(out, F.col("_k") + F.col("_offset")).drop("_bucket", "_k", "_offset")


def range_join(df: DataFrame, value: str, ranges: DataFrame, width: int) -> DataFrame:
    """Rows of ``df`` with the range ``[lo, hi)`` of ``ranges`` that holds ``value``: an equi-join on blocks of ``width`` with a residual comparison."""
    cut = ranges.where("lo < hi").withColumn("_block", F.explode(F.expr(f"sequence(lo div {width}L, (hi - 1) div {width}L)")))
    return df.withColumn("_block", F.expr(f"{value} div {width}L")).join(cut, "_block").where((F.col(value) >= F.col("lo")) & (F.col(value) < F.col("hi"))).drop("_block", "lo", "hi")


def asof(left: DataFrame, versions: DataFrame, on: str, by: list[str], columns: list[str]) -> DataFrame:
    """``left`` with the ``columns`` of the last row of ``versions`` at or before ``on``, for each ``by``."""
    marks = versions.select(*by, on, F.struct(*columns).alias("_found")).withColumn("_side", F.lit(0))
    rows = left.withColumn("_side", F.lit(1)).unionByName(marks, allowMissingColumns=True)
    last = Window.partitionBy(*by).orderBy(on, "_side").rowsBetween(Window.unboundedPreceding, 0)
    out = rows.withColumn("_last", F.last("_found", ignorenulls=True).over(last)).where("_side = 1")
    return out.select(*left.columns, *[F.col(f"_last.{c}").alias(c) for c in columns])
