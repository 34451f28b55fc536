"""Which of the proposed moves are made, group sizes staying as they are."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from twotier.functions.columns import bounded


def _ranked(prop: DataFrame) -> DataFrame:
    return prop.withColumn("rank", F.row_number().over(Window.partitionBy("cur", "best").orderBy(F.desc("gain"), "key")))


def _quotas(prop: DataFrame) -> DataFrame:
    counts = prop.groupBy("cur", "best").agg(F.count(F.lit(1)).alias("n"))
    back = counts.select(F.col("cur").alias("best"), F.col("best").alias("cur"), F.col("n").alias("m"))
    return counts.join(back, ["cur", "best"]).select("cur", "best", F.least("n", "m").alias("quota"))


def best_of(prop: DataFrame, quotas: DataFrame, by: list[str]) -> DataFrame:
    """The ``quota`` best of ``prop`` for each of ``by``: largest gains first, ties to the smaller key.

    Proposals are counted by gain; only those of the gain at which a quota ends are ranked, the others are taken or
    left by their gain, so a popular group does not put all its proposals in one sort.
    """
    levels = prop.groupBy(*by, "gain").agg(F.count(F.lit(1)).alias("n"))
    above = Window.partitionBy(*by).orderBy(F.desc("gain")).rowsBetween(Window.unboundedPreceding, -1)
    levels = levels.withColumn("above", F.coalesce(F.sum("n").over(above), F.lit(0))).join(quotas, by).withColumn("take", F.least("n", F.col("quota") - F.col("above"))).where("take > 0")
    rows = prop.join(levels.select(*by, "gain", "n", "take"), [*by, "gain"])
    whole = rows.where("take = n")
    edge = rows.where("take < n").withColumn("rank", F.row_number().over(Window.partitionBy(*by).orderBy("key"))).where("rank <= take")
    return whole.unionByName(edge.drop("rank")).select("key", "cur", "best", "gain")


def swap_pairwise(prop: DataFrame, by_level: bool = False) -> DataFrame:
    """As many moves from a to b as from b to a, the largest gains first, ties to the smaller key.

    ``by_level`` makes the same choice without sorting all proposals of a popular pair of groups.
    """
    quotas = _quotas(prop)
    if by_level:
        return best_of(prop, quotas, ["cur", "best"])
    return _ranked(prop).join(quotas, ["cur", "best"]).where("rank <= quota").select("key", "cur", "best", "gain")


def swap_weighted(prop: DataFrame) -> DataFrame:
    """Exchanges of weight (column ``weight``): each direction moves at most the lesser mass; groups drift by less than one object."""
    upto = Window.partitionBy("cur", "best").orderBy(F.desc("gain"), "key").rowsBetween(Window.unboundedPreceding, 0)
    mass = prop.groupBy("cur", "best").agg(F.sum("weight").alias("n"))
    back = mass.select(F.col("cur").alias("best"), F.col("best").alias("cur"), F.col("n").alias("m"))
    quota = mass.join(back, ["cur", "best"]).select("cur", "best", F.least("n", "m").alias("quota"))
    return prop.withColumn("upto", F.sum("weight").over(upto)).join(quota, ["cur", "best"]).where("upto <= quota").select("key", "cur", "best", "gain")


def swap_with_slack(prop: DataFrame, sizes: DataFrame, cap: int) -> DataFrame:
    """The exchange, then one-way moves into groups (``group, size``) while they stay within ``cap``."""
    swapped = swap_pairwise(prop, by_level=True)
    rest = prop.join(swapped.select("key"), "key", "left_anti")
    room = sizes.select(F.col("group").alias("best"), (F.lit(cap) - F.col("size")).alias("quota"))
    return swapped.unionByName(best_of(rest, room, ["best"]))


def circulation(counts: dict[tuple[int, int], int]) -> dict[tuple[int, int], int]:
    """How many moves of each pair can be made if groups may pass objects on in cycles.

    Pairs come first. Then a walk follows the smallest next group until it meets itself, the cycle takes what its
    scarcest move allows, and dead ends are left for good, until no cycle is left.
    """
    left = {k: n for k, n in counts.items() if n > 0 and k[0] != k[1]}
    quota = dict.fromkeys(left, 0)
    for a, b in sorted(left):
        if a < b and (b, a) in left:
            n = min(left[a, b], left[b, a])
            for e in ((a, b), (b, a)):
                quota[e] += n
                left[e] -= n
    out: dict[int, list[int]] = {}
    for a, b in sorted((e for e, n in left.items() if n), reverse=True):
        out.setdefault(a, []).append(b)  # the smallest is last
    for start in sorted(out):
        path, place = [start], {start: 0}
        while path:
            at = path[-1]
            while out.get(at) and not left[at, out[at][-1]]:
                out[at].pop()
            if not out.get(at):  # no cycle goes through here
                out.pop(at, None)
                del place[path.pop()]
                if path:
                    out[path[-1]].pop()
                continue
            to = out[at][-1]
            if to not in place:
                place[to] = len(path)
                path.append(to)
                continue
            cycle = [*path[place[to] :], to]
            edges = list(zip(cycle[:-1], cycle[1:], strict=True))
            n = min(left[e] for e in edges)
            for e in edges:
                quota[e] += n
                left[e] -= n
            for x in path[place[to] + 1 :]:
                del place[x]
            del path[place[to] + 1 :]
    return quota


#: Pairs of groups of which circulation takes the counts to the driver.
MOST_PAIRS = 1_000_000


def swap_circulation(prop: DataFrame, most_pairs: int = MOST_PAIRS) -> DataFrame:
    """Moves along cycles of any length; the matrix of counts goes to the driver, and more than ``most_pairs`` pairs are an error: exchange pairs there."""
    matrix = prop.groupBy("cur", "best").agg(F.count(F.lit(1)).alias("n"))
    rows = bounded(matrix, most_pairs, "pairs of groups").collect()
    quota = [(a, b, n) for (a, b), n in circulation({(r["cur"], r["best"]): r["n"] for r in rows}).items() if n]
    table = prop.sparkSession.createDataFrame(quota, "cur int, best int, quota long")
    return best_of(prop, table, ["cur", "best"])


def limit_moves(moves: DataFrame, most: int) -> DataFrame:
    """The best exchanges within a budget of ``most`` moves: the k-th move from a to b goes with the k-th from b to a, or not at all."""
    ranked = _ranked(moves)
    pair = ranked.withColumns({"a": F.least("cur", "best"), "b": F.greatest("cur", "best")})
    joint = pair.groupBy("a", "b", "rank").agg(F.sum("gain").alias("joint"), F.count(F.lit(1)).alias("n")).where("n = 2")
    best = joint.orderBy(F.desc("joint"), "a", "b", "rank").limit(most // 2)
    return pair.join(best.select("a", "b", "rank"), ["a", "b", "rank"], "left_semi").select("key", "cur", "best", "gain")


def apply_moves(assign: DataFrame, moves: DataFrame) -> DataFrame:
    return assign.join(moves.select("key", F.col("best").alias("new")), "key", "left").select("key", F.coalesce("new", "group").alias("group"))
