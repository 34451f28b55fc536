"""Both levels composed: objects to groups by an optimising run, groups to components by loads; many more groups than components."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from twotier.operators import dynamic_level
from twotier.operators.lookup import lookup
from twotier.operators.objectives import Objective
from twotier.operators.static_level import StaticConfig, StaticLevel
from twotier.sources.tables import saved


@dataclass
class TwoLevel:
    """An assignment with ``ratio`` groups for each component: 1 leaves the dynamic level nothing to decide, more give it finer shares to shift."""

    objective: Objective
    components: DataFrame
    ratio: int
    config: dict = field(default_factory=dict)
    key_group: DataFrame | None = None
    group_component: DataFrame | None = None

    @property
    def n_groups(self) -> int:
        return self.ratio * self.components.where("online and weight > 0").count()

    def fit(self, graph: DataFrame, keys: DataFrame, load: DataFrame, factors: tuple[int, ...] | None = None) -> TwoLevel:
        """Both levels anew; ``load(key, load)`` is what the groups' loads are summed from. ``factors`` run the static level coarse to fine."""
        n = self.n_groups
        static = StaticLevel(self.objective, StaticConfig(n, **self.config))
        self.key_group = static.fit_levels(graph, keys, factors)[-1] if factors else static.fit(graph, keys)
        if factors:
            n = 1
            for f in factors:
                n *= f
        return self._place(load, n)

    def _place(self, load: DataFrame, n: int) -> TwoLevel:
        spark = load.sparkSession
        groups = spark.range(n).select(F.col("id").cast("int").alias("group"))
        loads = groups.join(dynamic_level.group_load(load, self.key_group), "group", "left").withColumn("load", F.coalesce(F.col("load").cast("double"), F.lit(0.0)))
        live = self.components.where("online and weight > 0").count()
        self.group_component = saved(dynamic_level.greedy(loads, self.components, per_component=-(-n // live)).select("group", "component"), "placed")
        return self

    def update(self, graph: DataFrame, keys: DataFrame, **limits) -> TwoLevel:
        """The periodic static run; groups stay where they are."""
        self.key_group = StaticLevel(self.objective, StaticConfig(self.n_groups, **(self.config | limits))).update(self.key_group, graph, keys)
        return self

    def shift(self, loads: DataFrame, components: DataFrame | None = None, **limits) -> DataFrame:
        """The dynamic step on present loads of groups; objects stay in their groups. The moves: ``group, component, previous``."""
        self.components = components if components is not None else self.components
        moved = saved(dynamic_level.rebalance(self.group_component, loads, self.components, **limits), "placed")
        self.group_component = moved.select("group", "component")
        return moved.where("component <> previous")

    def lookup(self, keys: DataFrame) -> DataFrame:
        return lookup(keys, self.key_group, self.group_component, self.n_groups)
