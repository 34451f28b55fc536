"""Weighted consistent hashing, for ids of any kind."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from twotier.functions.columns import bounded, range_join
from twotier.functions.hashing import BITS, RING, stable_hash
from twotier.sources.tables import saved

#: Width of the blocks of the ring in a lookup: 1,024 of them.
BLOCK = 1 << (BITS - 10)
#: Arcs of a ring that go to the driver or are made by one task, and arcs of a block of a larger ring.
SMALL_RING, RING_BLOCK = 1_000_000, 20_000


def virtual_points(components: DataFrame, vnodes: int = 64, salt: str = RING) -> DataFrame:
    """``component, pos``: points in proportion to the weight; components that are offline or weigh nothing have none."""
    live = components.where("online and weight > 0")
    points = (live.agg(F.sum("weight")).first()[0] or 0) * vnodes
    # A small table of components is one task, but its points may be many.
    live = live if points < SMALL_RING else live.repartition(max(live.sparkSession.sparkContext.defaultParallelism, points // SMALL_RING), "component")
    rows = live.select("component", F.explode(F.sequence(F.lit(0).cast("long"), F.col("weight").cast("long") * vnodes - 1)).alias("i"))
    rows = rows.withColumn("pos", stable_hash(F.concat_ws("#", F.col("component").cast("string"), F.col("i").cast("string")), salt))
    return rows.groupBy("pos").agg(F.min("component").alias("component"))


def build_ring(components: DataFrame, vnodes: int = 64, salt: str = RING) -> DataFrame:
    """Half-open arcs ``lo, hi, component`` that cover every hash once: an id belongs to the first point at or above it, beyond the last to the first."""
    points = virtual_points(components, vnodes, salt).withColumn("_block", F.expr(f"pos div {BLOCK}L"))
    ends = points.groupBy("_block").agg(F.max("pos").alias("_last"), F.min(F.struct("pos", "component")).alias("_first"))
    before = ends.select("_block", F.lag("_last").over(Window.orderBy("_block")).alias("_before"))  # a row for each block
    inside = Window.partitionBy("_block").orderBy("pos")
    marked = points.withColumn("_lag", F.lag("pos").over(inside)).join(F.broadcast(before), "_block")
    arcs = marked.select((F.coalesce("_lag", "_before", F.lit(-1)) + 1).alias("lo"), (F.col("pos") + 1).alias("hi"), "component")
    wrap = ends.agg((F.max("_last") + 1).alias("lo"), F.lit(1 << BITS).alias("hi"), F.min("_first").alias("_first")).select("lo", "hi", F.col("_first.component").alias("component"))
    return arcs.unionByName(wrap).where("lo < hi")


def ring_lookup(ids: DataFrame, ring: DataFrame, id_col: str = "key", salt: str = RING) -> DataFrame:
    """``ids`` with ``component``. The ring is a small table; ids are neither sorted nor shuffled while it is broadcast."""
    return range_join(ids.withColumn("_h", stable_hash(F.col(id_col), salt)), "_h", ring, BLOCK).drop("_h")


def ring_lookup_searched(ids: DataFrame, ring: DataFrame, id_col: str = "key", salt: str = RING, most: int = SMALL_RING) -> DataFrame:
    """The same by binary search in a vectorised function. A ring of at most ``most`` arcs goes to the driver; a larger one is cut into blocks, each of which meets the ids of its hashes in a task."""
    ring = saved(ring, "ring")
    size = ring.count()
    if size > most:
        return _searched_by_block(ids, ring, id_col, salt, size)
    arcs = sorted((r["hi"], r["component"]) for r in ring.collect())
    stops, owners = np.array([a for a, _ in arcs]), np.array([c for _, c in arcs])

    @F.pandas_udf("int")
    def owner(h: pd.Series) -> pd.Series:
        return pd.Series(owners[np.searchsorted(stops, h.to_numpy(), side="right")], dtype="int32")

    return ids.withColumn("component", owner(stable_hash(F.col(id_col), salt)))


def _searched_by_block(ids: DataFrame, ring: DataFrame, id_col: str, salt: str, size: int) -> DataFrame:
    """Distinct ids are looked up, so that a popular one does not fill its block."""
    width = (1 << BITS) // (size // RING_BLOCK + 1) + 1
    cut = ring.select(F.explode(F.expr(f"sequence(lo div {width}L, (hi - 1) div {width}L)")).alias("_block"), "hi", "component")
    asked = ids.select(F.col(id_col).alias("_id")).where("_id is not null").distinct().withColumn("_h", stable_hash(F.col("_id"), salt)).withColumn("_block", F.expr(f"_h div {width}L"))

    def search(asked: pa.Table, arcs: pa.Table) -> pa.Table:
        stops, owners = (arcs.column(c).to_numpy() for c in ("hi", "component"))
        order = np.argsort(stops)
        owner = owners[order][np.searchsorted(stops[order], asked.column("_h").to_numpy(), side="right")] if len(asked) else np.empty(0)
        return pa.table({"_id": asked.column("_id"), "component": pa.array(owner.astype(np.int32))})

    found = asked.groupBy("_block").cogroup(cut.groupBy("_block")).applyInArrow(search, f"_id {dict(asked.dtypes)['_id']}, component int")
    return ids.join(found, F.col(id_col) == F.col("_id")).drop("_id")


def rendezvous(ids: DataFrame, components: DataFrame, id_col: str = "key", salt: str = RING) -> DataFrame:
    """Highest weighted score of id and component; ids times components, for few ids such as groups."""
    u = (stable_hash(F.concat_ws("@", F.col(id_col).cast("string"), F.col("component").cast("string")), salt) + 1) / F.lit(float((1 << BITS) + 1))
    live = bounded(components.where("online and weight > 0").select("component", "weight"), 100_000, "components")
    scored = ids.join(F.broadcast(live), F.lit(True)).withColumn("score", F.col("weight") / -F.ln(u))
    return scored.groupBy(id_col).agg(F.max(F.struct("score", (-F.col("component")).alias("c"))).alias("b")).select(id_col, (-F.col("b.c")).cast("int").alias("component"))
