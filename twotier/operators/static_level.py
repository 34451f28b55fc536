"""The static level: objects to groups, by repeated proposals and balanced swaps."""

from __future__ import annotations

import time
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from twotier.functions.hashing import DAMPING, unit_hash
from twotier.operators import initial, swap
from twotier.operators.objectives import Objective
from twotier.sources.tables import forget, saved


@dataclass
class StaticConfig:
    """Inputs of a run besides the graph: number of groups, allowed imbalance and limits."""

    n_groups: int
    epsilon: float = 0.0  # above 0: one-way moves are made too, up to (1 + epsilon) times the mean size
    max_iter: int = 10
    min_gain: float = 1
    tolerance: float | None = 1e-3  # relative improvement below which two rounds in a row end the run; None: all rounds
    participation: float = 1.0  # share of proposals considered in a round; below 1, neighbours seldom chase each other
    max_moved_fraction: float = 1.0  # of all objects, against the assignment that the run started from
    swap: str = "by_level"  # pairwise (ranks all proposals of a pair of groups), by_level (the same choice, ranks one gain only), circulation
    keep_best: bool = True


@dataclass
class StaticLevel:
    objective: Objective
    config: StaticConfig
    history: list[dict] = field(default_factory=list)
    _read: list[DataFrame] = field(default_factory=list)

    def _done(self) -> None:
        forget(*self._read)
        self._read.clear()

    def step(self, graph: DataFrame, assign: DataFrame, k: int, budget: int | None = None, size: int | None = None, damped: bool = True) -> DataFrame:
        """The moves of one round."""
        c = self.config
        prop = self.objective.gains(graph, assign).where(F.col("gain") >= c.min_gain)
        if damped and c.participation < 1:
            prop = prop.where(unit_hash(F.col("key"), f"{DAMPING}:{k}") < c.participation)
        prop = saved(prop, "proposals")  # a swap reads them several times
        self._read.append(prop)
        if c.epsilon > 0 and budget is None:
            sizes = assign.groupBy("group").agg(F.count(F.lit(1)).alias("size"))
            return swap.swap_with_slack(prop, sizes, int((1 + c.epsilon) * size / c.n_groups))
        moves = {"pairwise": swap.swap_pairwise, "by_level": lambda p: swap.swap_pairwise(p, by_level=True), "circulation": swap.swap_circulation}[c.swap](prop)
        return moves if budget is None else swap.limit_moves(moves, budget)

    def fit(self, graph: DataFrame, keys: DataFrame, start: DataFrame | None = None) -> DataFrame:
        """``key, group`` after convergence or the iteration cap; each round is one saved table and two numbers on the driver."""
        c = self.config
        begun = saved(start if start is not None else initial.random_balanced(keys, c.n_groups), "assign")
        n = begun.count()
        assign = best = begun
        score = best_score = self.objective.score(graph, assign)
        self.history = [{"iter": 0, "score": score, "moved": 0, "seconds": 0.0}]
        calm = 0
        for k in range(1, c.max_iter + 1):
            at = time.time()
            budget = None
            if c.max_moved_fraction < 1:
                moved = begun.join(assign.select("key", F.col("group").alias("g")), "key").where(F.col("group") != F.col("g")).count()
                budget = int(c.max_moved_fraction * n) - moved
                if budget < 2:
                    break
            moves = saved(self.step(graph, assign, k, budget, n), "moves")
            self._done()
            moved = moves.count()
            if not moved:  # with damping, a round without takers says nothing yet
                idle = c.participation == 1 or self.step(graph, assign, k, budget, n, damped=False).isEmpty()
                self._done()
                if idle:
                    break
                continue
            before, assign = assign, saved(swap.apply_moves(assign, moves), "assign")
            forget(moves)
            new = self.objective.score(graph, assign)
            self.history.append({"iter": k, "score": new, "moved": moved, "seconds": time.time() - at})
            calm = calm + 1 if c.tolerance is not None and new - score < c.tolerance * max(abs(score), 1e-9) else 0
            score = new
            if score > best_score:
                forget(*(x for x in (best,) if x is not begun and x is not before))
                best, best_score = assign, score
            if before is not begun and before is not best:
                forget(before)
            if calm >= 2:
                break
        return best if c.keep_best else assign

    def fit_levels(self, graph: DataFrame, keys: DataFrame, factors: tuple[int, ...]) -> list[DataFrame]:
        """Coarse to fine: a run with few groups, each of which is then split, and so on; the table of every level.

        With few groups almost every proposal finds one to be exchanged with, so communities settle early; a start with
        all groups at once leaves most proposals without a counterpart. The product of the factors is the number of
        groups; ``config.n_groups`` is not read.
        """
        out, n, start, history = [], 1, None, []
        for factor in factors:
            n *= factor
            level = StaticLevel(self.objective, replace(self.config, n_groups=n))
            start = level.fit(graph, keys, start if start is None else initial.split_groups(start, factor))
            history += [{"groups": n} | step for step in level.history]
            out.append(start)
        self.history = history
        return out

    def update(self, previous: DataFrame, graph: DataFrame, keys: DataFrame) -> DataFrame:
        """The periodic run: from the previous assignment, with new objects placed and vanished ones gone."""
        return self.fit(graph, keys, initial.warm_start(previous, keys, self.config.n_groups))


def unrolled(graph: DataFrame, assign: DataFrame, objective: Objective, rounds: int) -> DataFrame:
    """A fixed number of plain rounds, without damping, stop rule or best iterate."""
    for _ in range(rounds):
        assign = saved(swap.apply_moves(assign, swap.swap_pairwise(objective.gains(graph, assign).where("gain >= 1"), by_level=True)), "assign")
    return assign


def repair_balance(assign: DataFrame, n_groups: int, cap: int) -> DataFrame:
    """Groups above ``cap`` give up their excess, largest keys first, to the emptiest groups."""
    from pyspark.sql import Window

    place = F.row_number().over(Window.partitionBy("group").orderBy("key"))
    ranked = assign.withColumn("place", place)
    kept = ranked.where(F.col("place") <= cap).select("key", "group")
    return initial.warm_start(kept, assign.select("key"), n_groups)
