"""What a move would gain, all other objects staying: ``key, cur, best, gain``."""

from __future__ import annotations

from typing import Protocol

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from twotier.operators import dense, measures, packed
from twotier.operators.graph import symmetric


#: Groups up to which gains are summed in dense rows.
MOST_DENSE = 2048


class Objective(Protocol):
    """Anything that can say which group is best for each object and how good an assignment is (larger is better)."""

    def gains(self, graph: DataFrame, assign: DataFrame) -> DataFrame: ...

    def score(self, graph: DataFrame, assign: DataFrame) -> float: ...


class EdgeCut:
    """Edges inside groups, by weight. The graph has ``src, dst, w``."""

    def __init__(self):
        self._held: tuple[DataFrame, packed.Packed] | None = None

    def packed(self, graph: DataFrame, assign: DataFrame) -> packed.Packed | None:
        """The graph packed once for all rounds, where keys are whole numbers and not too many."""
        rows = lambda: symmetric(graph).select(F.col("src").alias("owner"), F.col("dst").alias("member"), "w")
        held = packed.packed(self._held, graph, rows, "src", assign, MOST_DENSE)
        self._held = held or self._held
        return held[1] if held else None

    def gains(self, graph: DataFrame, assign: DataFrame) -> DataFrame:
        if found := self.packed(graph, assign):
            return found.near(assign)
        there = assign.select(F.col("key").alias("dst"), "group")
        tally = symmetric(graph).join(there, "dst").groupBy("src", "group").agg(F.sum("w").alias("w"))
        rows = tally.join(assign.select(F.col("key").alias("src"), F.col("group").alias("cur")), "src")
        other = F.when(F.col("group") != F.col("cur"), F.struct("w", (-F.col("group")).alias("g")))
        best = rows.groupBy("src", "cur").agg(F.sum(F.when(F.col("group") == F.col("cur"), F.col("w")).otherwise(0)).alias("own"), F.max(other).alias("b")).where("b is not null")
        return best.select(F.col("src").alias("key"), "cur", (-F.col("b.g")).cast("int").alias("best"), (F.col("b.w") - F.col("own")).alias("gain"))

    def score(self, graph: DataFrame, assign: DataFrame) -> float:
        if found := self.packed(graph, assign):
            return found.locality(assign)
        return measures.edge_locality(graph, assign, weighted=True).first()["locality"]


class Fanout:
    """Groups that queries touch. The graph has ``query, record`` and may have ``qw``, how often a query is asked.

    ``p`` below 1 discounts a further touch of a group by (1 - p) to the number of touches, which rewards moves that a
    count of groups does not see yet; 1 counts groups.
    """

    def __init__(self, p: float = 1.0, weight: str | None = None):
        self.p, self.weight = p, weight
        self._shape: tuple[DataFrame | None, int, int] = None, 0, 0
        self._held: tuple[DataFrame, packed.Packed] | None = None

    def packed(self, graph: DataFrame, assign: DataFrame) -> packed.Packed | None:
        """The graph packed once for all rounds, where keys are whole numbers and not too many."""
        if self.p == 1 or self.weight:
            return None
        rows = lambda: graph.select(F.col("query").alias("owner"), F.col("record").alias("member"))
        held = packed.packed(self._held, graph, rows, "record", assign, MOST_DENSE)
        self._held = held or self._held
        return held[1] if held else None

    def dense_groups(self, graph: DataFrame, assign: DataFrame) -> int:
        """The number of groups, if queries read so many records that their rows of groups are well filled; else 0."""
        if self.p == 1 or self.weight:
            return 0
        if self._shape[0] is not graph:
            self._shape = graph, *graph.agg(F.count(F.lit(1)), F.approx_count_distinct("query")).first()
        groups = (assign.agg(F.max("group")).first()[0] or 0) + 1
        return groups if groups <= MOST_DENSE and 2 * self._shape[1] >= groups * self._shape[2] else 0

    def gains(self, graph: DataFrame, assign: DataFrame) -> DataFrame:
        if found := self.packed(graph, assign):
            return found.gains(assign, self.p)
        if groups := self.dense_groups(graph, assign):
            return dense.gains(graph, assign, self.p, groups, self._shape[1])
        qw = F.col(self.weight) if self.weight else F.lit(1).cast("long")
        edges = graph.select("query", "record", qw.alias("qw"))
        placed = edges.join(assign.select(F.col("key").alias("record"), F.col("group").alias("cur")), "record")
        counts = placed.groupBy("query", F.col("cur").alias("group")).agg(F.count(F.lit(1)).alias("n"))
        if self.p != 1:  # powers of counts, not of the many rows that they meet
            rest = F.lit(1 - self.p)
            counts = counts.select("query", "group", (F.lit(self.p) * F.pow(rest, F.col("n") - 1)).alias("lost"), (F.lit(self.p) * (1 - F.pow(rest, F.col("n")))).alias("won"))
        seen = placed.join(counts, "query")
        here = F.col("group") == F.col("cur")
        if self.p == 1:
            lost, won = (F.when(F.col("n") == 1, F.col("qw")).otherwise(0), F.col("qw"))
        else:
            lost, won = F.col("lost") * F.col("qw"), F.col("won") * F.col("qw")
        parts = seen.groupBy("record", "cur", "group").agg(F.sum(F.when(here, lost - F.col("qw") * (1 if self.p == 1 else self.p)).otherwise(won)).alias("part"))
        other = F.when(~here, F.struct(F.round("part", 9).alias("part") if self.p != 1 else F.col("part"), (-F.col("group")).alias("g")))
        best = parts.groupBy("record", "cur").agg(F.sum(F.when(here, F.col("part")).otherwise(0)).alias("own"), F.max(other).alias("b")).where("b is not null")
        gain = F.col("own") + F.col("b.part")
        return best.select(F.col("record").alias("key"), "cur", (-F.col("b.g")).cast("int").alias("best"), (gain if self.p == 1 else F.round(gain, 6)).alias("gain"))

    def score(self, graph: DataFrame, assign: DataFrame) -> float:
        if found := self.packed(graph, assign):
            return -found.fanout(assign)
        return -measures.fanout(graph, assign, weight=self.weight).first()["fanout"]
