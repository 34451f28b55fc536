"""The dynamic level: groups to components, by loads, capacities and history.

Inputs have one row for each group or component; where a policy is sequential it runs in one task for each replica.
"""

from __future__ import annotations

import heapq

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from twotier.functions.columns import bounded
from twotier.operators import measures
from twotier.operators.ring import build_ring, ring_lookup


#: Rows of a table of components that the driver takes.
MOST_COMPONENTS = 1_000_000


def group_load(log: DataFrame, key_group: DataFrame, by: tuple[str, ...] = (), load: str = "load") -> DataFrame:
    """Historical load of every group: ``log(key, load, ...)`` summed, for each of ``by`` (a window, say)."""
    return log.join(key_group, "key").groupBy("group", *by).agg(F.sum(load).alias("load"))


def predict_load(history: DataFrame, how: str = "mean", windows: int = 4, decay: float = 0.5) -> DataFrame:
    """Next load of each group from ``history(group, window, load)``: the mean of the last windows, the last one, or a mean that decays with age."""
    order = Window.partitionBy("group").orderBy(F.desc("window"))
    rows = history.withColumn("age", F.row_number().over(order) - 1).where(F.col("age") < (1 if how == "last" else windows))
    weight = F.pow(F.lit(decay), F.col("age")) if how == "decay" else F.lit(1.0)
    return rows.groupBy("group").agg((F.sum(F.col("load") * weight) / F.sum(weight)).alias("load"))


def random_placement(groups: DataFrame, components: DataFrame, vnodes: int = 64) -> DataFrame:
    """Many groups at random, in proportion to weights: the ring on group ids."""
    return ring_lookup(groups.select("group"), build_ring(components, vnodes), "group").select("group", "component")


def serpentine(loads: DataFrame, n_components: int) -> DataFrame:
    """Equal numbers of groups: in order of load, dealt forth and back over the components."""
    ranked = loads.withColumn("i", F.row_number().over(Window.orderBy(F.desc("load"), "group")) - 1)  # a row for each group
    row, col = F.expr(f"i div {n_components}"), F.col("i") % n_components
    return ranked.select("group", "load", F.when(row % 2 == 0, col).otherwise(n_components - 1 - col).cast("int").alias("component"))


def greedy(loads: DataFrame, components: DataFrame, per_component: int | None = None, dims: tuple[str, ...] = ("load",), replicas: int = 1) -> DataFrame:
    """``replica, group, component``: largest group first, to the component whose largest relative load stays least.

    ``components(component, weight, online)``; a weight is the desired load (of every dimension). ``per_component``
    limits the groups of a component. Replicas are decided each by itself, ties turned by the replica's number.
    """
    live = bounded(components.where("online and weight > 0"), MOST_COMPONENTS, "components")
    parts = [(r["component"], float(r["weight"])) for r in live.orderBy("component").collect()]
    if not parts:
        raise ValueError("no component is online with a positive weight")
    spark = loads.sparkSession
    if per_component is not None and (n := loads.count()) > per_component * len(parts):
        raise ValueError(f"{n} groups do not fit on {len(parts)} components with {per_component} each")

    def place(rows: pd.DataFrame) -> pd.DataFrame:
        replica = int(rows["replica"].iloc[0])
        total = {d: max(1e-12, float(rows[d].astype(float).sum())) for d in dims}
        size = rows[list(dims)].astype(float).div(pd.Series(total)).max(axis=1)
        rows = rows.assign(size=size).sort_values(["size", "group"], ascending=[False, True])
        turned = parts[replica % len(parts) :] + parts[: replica % len(parts)]
        state = {c: dict.fromkeys(dims, 0.0) for c, _ in turned}
        room = {c: per_component if per_component is not None else len(rows) for c, _ in turned}
        rank = {c: i for i, (c, _) in enumerate(turned)}
        weight = dict(turned)
        out = []
        if len(dims) == 1:
            heap = [(0.0, rank[c], c) for c, _ in turned]
            heapq.heapify(heap)
            for g, load in zip(rows["group"], rows[dims[0]].astype(float), strict=True):
                best = None
                held = []
                # the next load differs by weight, so look at candidates in order of their present one
                while heap and (best is None or heap[0][0] < best[0]):
                    now, k, c = heapq.heappop(heap)
                    held.append((now, k, c))
                    if room[c] and (best is None or (now + load / weight[c], k) < best[:2]):
                        best = (now + load / weight[c], k, c)
                c = best[2]
                room[c] -= 1
                for now, k, x in held:
                    heapq.heappush(heap, (best[0], k, x) if x == c else (now, k, x))
                out.append((g, c))
        else:
            for row in rows.to_dict("records"):
                c = min((x for x, _ in turned if room[x]), key=lambda x: (max((state[x][d] + float(row[d])) / total[d] / weight[x] for d in dims), rank[x]))
                for d in dims:
                    state[c][d] += float(row[d])
                room[c] -= 1
                out.append((row["group"], c))
        return pd.DataFrame({"replica": replica, "group": [g for g, _ in out], "component": [c for _, c in out]})

    copies = loads.join(F.broadcast(spark.range(replicas).select(F.col("id").cast("int").alias("replica"))), F.lit(True))
    return copies.groupBy("replica").applyInPandas(place, "replica int, group int, component int")


def overloaded(group_component: DataFrame, loads: DataFrame, components: DataFrame, theta: float) -> DataFrame:
    """Components above (1 + theta) times their desired load, and offline ones that still hold groups, worst first."""
    held = group_component.join(loads, "group").groupBy("component").agg(F.sum("load").alias("load"), F.count(F.lit(1)).alias("groups"))
    rows = components.join(held, "component").withColumn("ratio", F.when(F.col("online"), F.col("load").cast("double") / F.col("weight")))
    over = rows.where(~F.col("online") | (F.col("ratio") > 1 + theta))
    return over.select("component", "groups", "load", measures.r6(F.col("ratio")).alias("ratio"), F.rank().over(Window.orderBy(F.col("ratio").desc_nulls_first())).alias("place"))


class Shifts:
    """Threshold-triggered shifts of one replica: where its groups are, and how they move when loads change.

    Components have ``(desired load, online)``; ``homes`` lists former components of a group, the latest first.
    """

    def __init__(self, at: dict[int, int], components: dict[int, tuple[float, bool]], homes: dict[int, list[int]] | None = None):
        self.at, self.components, self.homes = dict(at), components, homes or {}
        self.live = [c for c, (w, on) in sorted(components.items()) if on and w > 0]

    def _put(self, g: int, c: int) -> None:
        was = self.at[g]
        self.total[was] -= self.load[g]
        self.held[was].discard(g)
        self.at[g] = c
        self.total[c] += self.load[g]
        self.held[c].add(g)
        self.moves += 1

    def _target(self, g: int, force: bool) -> int | None:
        fits = [c for c in self.live if c != self.at[g] and self.total[c] + self.load[g] <= self.components[c][0]]
        for c in self.homes.get(g, []):
            if c in fits:
                return c
        pool = fits or ([c for c in self.live if c != self.at[g]] if force else [])
        return min(pool, key=lambda c: ((self.total[c] + self.load[g]) / self.components[c][0], c)) if pool else None

    def run(self, load: dict[int, float], theta: float, move_cost: float, max_moves: int | None = None) -> int:
        """Shift groups for these loads; how many moved."""
        self.load = {g: load.get(g, 0.0) for g in self.at}
        self.total = dict.fromkeys([*self.components, *self.at.values()], 0.0)
        self.held: dict[int, set] = {c: set() for c in self.total}
        for g, c in self.at.items():
            self.total[c] += self.load[g]
            self.held[c].add(g)
        self.moves = 0
        desired, total, load = {c: w for c, (w, _) in self.components.items()}, self.total, self.load
        for c in sorted(self.held):
            if c not in self.live:
                for g in sorted(self.held[c], key=lambda g: (-load[g], g)):
                    if (to := self._target(g, True)) is not None:
                        self._put(g, to)
        stuck: set[int] = set()
        while max_moves is None or self.moves < max_moves:
            over = [c for c in self.live if c not in stuck and total[c] > desired[c] * (1 + theta)]
            if not over:
                break
            c = max(over, key=lambda c: (total[c] / desired[c], -c))
            enough = [g for g in self.held[c] if total[c] - load[g] <= desired[c]]
            order = sorted(enough, key=lambda g: (load[g], g)) or sorted(self.held[c], key=lambda g: (-load[g], g))
            for g in order:
                to = self._target(g, False)
                if to is not None and total[c] / desired[c] - max((total[c] - load[g]) / desired[c], (total[to] + load[g]) / desired[to]) > move_cost:
                    self._put(g, to)
                    break
            else:
                stuck.add(c)
        return self.moves


def _specification(components: DataFrame) -> dict[int, tuple[float, bool]]:
    return {r["component"]: (float(r["weight"]), bool(r["online"])) for r in bounded(components, MOST_COMPONENTS, "components").collect()}


def rebalance(group_component: DataFrame, loads: DataFrame, components: DataFrame, theta: float = 0.1, move_cost: float = 0.0, max_moves: int | None = None, memory: DataFrame | None = None) -> DataFrame:
    """``group, component, previous``: only components above the threshold give groups away, as few as it takes.

    The worst component gives the smallest group that brings it to its desired load, else its largest, to a remembered
    former home that has room, else to the component with the least resulting ratio that has. A move must lessen the
    ratio by ``move_cost``. Offline components give everything, room or not. Where ``group_component`` has a
    ``replica``, each is decided by itself, and ``loads`` and ``memory`` may have one too.
    """
    spec = _specification(components)
    by_replica = "replica" in group_component.columns
    own_memory = memory is not None and "replica" in memory.columns
    former: dict[int, dict[int, list[int]]] = {}
    if memory is not None:
        for r in memory.orderBy(F.desc("last_seen"), "component").collect():  # a row for each group and former home
            former.setdefault(r["replica"] if own_memory else 0, {}).setdefault(r["group"], []).append(r["component"])

    def move(rows: pd.DataFrame) -> pd.DataFrame:
        replica = int(rows["replica"].iloc[0])
        at = dict(zip(rows["group"].astype(int), rows["component"].astype(int), strict=True))
        shifts = Shifts(at, spec, former.get(replica if own_memory else 0))
        shifts.run(dict(zip(rows["group"].astype(int), rows["load"].astype(float), strict=True)), theta, move_cost, max_moves)
        return pd.DataFrame({"replica": replica, "group": list(at), "component": [shifts.at[g] for g in at], "previous": list(at.values())})

    placed = group_component.select("replica" if by_replica else F.lit(0).alias("replica"), "group", "component")
    on = ["replica", "group"] if by_replica and "replica" in loads.columns else ["group"]
    rows = placed.join(loads.select(*on, "load"), on, "left").withColumn("load", F.coalesce(F.col("load").cast("double"), F.lit(0.0)))
    out = rows.select("replica", "group", "component", "load").groupBy("replica").applyInPandas(move, "replica int, group int, component int, previous int")
    return out if by_replica else out.drop("replica")


def replay(loads: DataFrame, start: DataFrame, components: DataFrame, theta: float = 0.1, move_cost: float = 0.0) -> DataFrame:
    """``replica, step, moved_groups, imbalance``: rebalancing at every window of ``loads(window, group, load)``, each replica of ``start(replica, group, component)`` by itself.

    A task replays one replica: it keeps the placement and the former homes of its groups from window to window. Windows
    come in order and are numbered from 0; the imbalance is the one after the shifts.
    """
    spec = _specification(components)

    def run(key: tuple, placed: pd.DataFrame, seen: pd.DataFrame) -> pd.DataFrame:
        shifts = Shifts(dict(zip(placed["group"].astype(int), placed["component"].astype(int), strict=True)), spec)
        out = []
        for step, (_, now) in enumerate(seen.groupby("window", sort=True)):
            before = dict(shifts.at)
            moved = shifts.run(dict(zip(now["group"].astype(int), now["load"].astype(float), strict=True)), theta, move_cost)
            for g, c in before.items():
                if shifts.at[g] != c:
                    shifts.homes[g] = [c, *(x for x in shifts.homes.get(g, []) if x != c)]
            ratios = [shifts.total.get(c, 0.0) / w for c, (w, _) in spec.items() if w > 0]
            mean = sum(ratios) / len(ratios)
            out.append((key[0], step, moved, max(ratios) / mean - 1 if mean else 0.0))
        return pd.DataFrame(out, columns=["replica", "step", "moved_groups", "imbalance"])

    names = [(r["replica"],) for r in bounded(start.select("replica").distinct(), 1000, "replicas").collect()]
    replicas = loads.sparkSession.createDataFrame(names, "replica int")
    each = loads.select("window", "group", F.col("load").cast("double").alias("load")).join(F.broadcast(replicas), F.lit(True))
    return start.select("replica", "group", "component").groupBy("replica").cogroup(each.groupBy("replica")).applyInPandas(run, "replica int, step int, moved_groups long, imbalance double")


def choose_group_count(users: DataFrame, components: DataFrame, counts: list[int], target: float, assign, salts: tuple[str, ...] = ("17", "31", "37")) -> DataFrame:
    """Mean imbalance over known windows and salts for each number of groups, and the smallest that meets ``target``.

    ``users(key, window, load)``; ``assign(n)`` gives the key-to-group table of n groups.
    """
    out = None
    weights = components.where("online").select("component", "weight")
    for n in counts:
        kg = assign(n)
        loads = users.join(kg, "key").groupBy("group", "window").agg(F.sum("load").alias("load"))
        groups = users.sparkSession.range(n).select(F.col("id").cast("int").alias("group"))
        for salt in salts:
            gc = ring_lookup(groups, build_ring(components, 64, salt), "group", salt)
            per = loads.join(gc.select("group", "component"), "group").groupBy("window", "component").agg(F.sum("load").alias("load"))
            full = users.select("window").distinct().join(F.broadcast(weights), F.lit(True)).join(per, ["window", "component"], "left")
            r = F.coalesce(F.col("load").cast("double"), F.lit(0.0)) / F.col("weight")
            one = full.groupBy("window").agg((F.max(r) / F.avg(r) - 1).alias("imbalance")).agg(F.avg("imbalance").alias("imbalance")).select(F.lit(n).alias("groups"), F.lit(salt).alias("salt"), "imbalance")
            out = one if out is None else out.unionByName(one)
    mean = out.groupBy("groups").agg(measures.r6(F.avg("imbalance")).alias("imbalance"))
    least = F.min(F.when(F.col("imbalance") <= target, F.col("groups"))).over(Window.partitionBy())
    return mean.withColumn("chosen", F.coalesce(F.col("groups") == least, F.lit(False)))
