"""Exact top-k inner products by a vector-approximation file.

Vectors are turned into integers. The file holds, for each distinct vector, one cell number of a byte for each
dimension. A first scan reads only the cells: they bound every inner product from both sides, and a vector stays a
candidate of a query while its upper bound reaches the k-th best lower bound. Candidates are then read exactly in the
order of their bounds: the first ones settle a k-th best score, and only those whose bound still reaches it follow.

Equal vectors are one entry with their smallest distinct ids, as many as any answer can need, so a group of copies costs no more
than one. Queries are taken in blocks of at most ``QUERY_BLOCK``, which are sent to the scan as they are.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from twotier.llm.common import documents, durable

CELLS, QUERY_BLOCK, FIRST_READS = 256, 4096, 16


def integer_vectors(vectors: DataFrame, id_col: str = "vec_id", vector_col: str = "embedding", scale: int = 1024) -> DataFrame:
    """``vec_id, x`` with x = floor(scale * component); rows whose vector or a component is null or not finite are left out. Scaled components must stay below 2 ** 28."""
    usable = F.col(vector_col).isNotNull() & F.forall(vector_col, lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) < float("inf")))
    return vectors.where(usable).select(F.col(id_col).cast("long").alias("vec_id"), F.transform(vector_col, lambda v: F.floor(v.cast("double") * scale).cast("long")).alias("x"))


def distinct_vectors(rows: DataFrame, most: int) -> DataFrame:
    """``cls, x, ids``: each distinct vector with the ``most`` smallest distinct ids that have it, each with its rows ``n``."""
    order = Window.partitionBy("x").orderBy(F.asc_nulls_last("vec_id"))
    few = rows.groupBy("x", "vec_id").agg(F.count(F.lit(1)).alias("n")).withColumn("place", F.row_number().over(order)).where(F.col("place") <= most)
    return few.groupBy("x").agg(F.array_sort(F.collect_list(F.struct("vec_id", "n"))).alias("ids")).select(F.xxhash64("x").alias("cls"), "x", "ids")


def approximations(classes: DataFrame) -> tuple[DataFrame, list[tuple[int, int]]]:
    """``cls, cells binary`` and each dimension's first value and cell width."""
    ranges = classes.select(F.posexplode("x").alias("d", "v")).groupBy("d").agg(F.min("v").alias("lo"), F.max("v").alias("hi")).orderBy("d").collect()  # a row for each dimension
    grid = [(r["lo"], (r["hi"] - r["lo"]) // CELLS + 1) for r in ranges]
    low, width = np.array([g[0] for g in grid]), np.array([g[1] for g in grid])

    def cells(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            yield pd.DataFrame({"cls": batch["cls"], "cells": [((x - low[: len(x)]) // width[: len(x)]).astype(np.uint8).tobytes() for x in batch["x"]]})

    return classes.select("cls", "x").mapInPandas(cells, "cls long, cells binary"), grid


def candidates(file: DataFrame, grid: list[tuple[int, int]], queries: list[tuple[int, list[int]]], k: int) -> DataFrame:
    """``query, cls, low, high``: bounds of the vectors that can be among the k best of a query, judged against the k best lower bounds that the task has seen."""
    dims = len(grid)
    low, width = np.array([g[0] for g in grid], np.int64), np.array([g[1] for g in grid], np.int64)
    ids = np.array([q for q, _ in queries], np.int64)
    points = np.zeros((len(queries), dims), np.int64)
    for i, (_, x) in enumerate(queries):
        points[i, : len(x)] = x
    sent = file.sparkSession.sparkContext.broadcast((ids, points))  # QUERY_BLOCK rows at most

    def scan(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        ids, points = sent.value
        best = np.full((len(ids), k), np.iinfo(np.int64).min)  # of each query the k largest lower bounds so far
        for batch in batches:
            for at in range(0, len(batch), 2048):
                part = batch.iloc[at : at + 2048]
                cls = part["cls"].to_numpy()
                cells = np.zeros((len(part), dims), np.int64)
                known = np.zeros((len(part), dims), bool)
                for i, raw in enumerate(part["cells"]):
                    cells[i, : len(raw)] = np.frombuffer(raw, np.uint8)
                    known[i, : len(raw)] = True
                start = np.where(known, low + cells * width, 0)  # a shorter vector has zeros behind
                for q in range(0, len(ids), 256):
                    p = points[q : q + 256]
                    base = np.einsum("md,qd->qm", start, p)
                    slack_up, slack_down = np.maximum(p, 0) @ (width - 1), np.minimum(p, 0) @ (width - 1)
                    least, most = base + slack_down[:, None], base + slack_up[:, None]
                    best[q : q + 256] = np.partition(np.concatenate([best[q : q + 256], least], axis=1), -k, axis=1)[:, -k:]
                    i, j = np.nonzero(most >= best[q : q + 256].min(axis=1)[:, None])
                    yield pd.DataFrame({"query": ids[q + i], "cls": cls[j], "low": least[i, j], "high": most[i, j]})

    return file.mapInPandas(scan, "query long, cls long, low long, high long")


def exact(pairs: DataFrame, classes: DataFrame) -> DataFrame:
    ours = classes.select(F.col("cls").alias("query"), F.col("x").alias("qx"))
    joined = pairs.join(ours, "query").join(classes.select("cls", "x"), "cls")
    product = F.aggregate(F.zip_with("qx", "x", lambda a, b: F.coalesce(a * b, F.lit(0).cast("long"))), F.lit(0).cast("long"), lambda s, v: s + v)
    return joined.select("query", "cls", product.alias("score"))


def top_k(vectors: DataFrame, is_query: F.Column, k: int = 10, id_col: str = "vec_id", vector_col: str = "embedding") -> DataFrame:
    """``query_id, rank, vec_id, score``: the k largest inner products of every query, ties to the smaller id.

    A row does not answer itself, nor does another row with its id; rows without an id answer and come last among ties. Fewer rows than k give all. Repeated rows answer,
    and ask, once each, as in the SQL: the rows of a query's id are ranked together. Shorter vectors count as if zeros
    followed. Other columns are ignored.
    """
    rows = durable(integer_vectors(vectors.withColumn("_q", is_query), id_col, vector_col).join(vectors.where(is_query).select(F.col(id_col).cast("long").alias("vec_id")).distinct().withColumn("asks", F.lit(True)), "vec_id", "left"), "vectors")
    classes = durable(distinct_vectors(rows.select("vec_id", "x"), k + 1), "vector-classes")
    asking = durable(rows.where("asks").groupBy(F.col("vec_id").alias("query_id"), F.xxhash64("x").alias("query")).agg(F.count(F.lit(1)).alias("asked")), "vector-asking")
    # An id has a place of its own under each of its vectors; beside these, k places are left.
    most = k + (asking.groupBy("query_id").agg(F.count(F.lit(1)).alias("n")).agg(F.max("n")).first()[0] or 1)
    reads = max(FIRST_READS, most)
    points = durable(asking.select("query").distinct().join(classes.select(F.col("cls").alias("query"), "x"), "query"), "vector-queries")
    file, grid = approximations(classes)
    file = durable(file, "vector-approximations")

    n = points.count()
    blocks = max(1, -(-n // (QUERY_BLOCK // 2)))  # dealt by hash; a block of twice the mean would be cut again below
    found = None
    for b in range(blocks):
        taken = [(r["query"], r["x"]) for r in points.where(F.pmod("query", F.lit(blocks)) == b).toLocalIterator()]
        for at in range(0, len(taken), QUERY_BLOCK):
            part = durable(candidates(file, grid, taken[at : at + QUERY_BLOCK], most), "vector-candidates")
            found = part if found is None else found.unionByName(part)
    if found is None:
        return vectors.sparkSession.createDataFrame([], "query_id long, rank int, vec_id long, score long")

    by_low, by_high = Window.partitionBy("query").orderBy(F.desc("low"), "cls"), Window.partitionBy("query").orderBy(F.desc("high"), "cls")
    sure = found.withColumn("r", F.row_number().over(by_low)).where(F.col("r") <= most).groupBy("query").agg(F.min("low").alias("kth"), F.count(F.lit(1)).alias("c"))
    alive = found.join(sure, "query").where((F.col("high") >= F.col("kth")) | (F.col("c") < most)).withColumn("place", F.row_number().over(by_high))
    alive = durable(alive.select("query", "cls", "high", "place"), "vector-alive")
    first = durable(exact(alive.where(F.col("place") <= reads), classes), "vector-scores")
    best = first.withColumn("r", F.row_number().over(Window.partitionBy("query").orderBy(F.desc("score"), "cls"))).where(F.col("r") <= most).groupBy("query").agg(F.min("score").alias("kth"))
    more = exact(alive.where(F.col("place") > reads).join(best, "query").where("high >= kth").select("query", "cls"), classes)
    scores = first.unionByName(more)

    answers = scores.join(classes.select("cls", "ids"), "cls").select("query", "score", F.explode("ids").alias("id")).select("query", "score", "id.vec_id", "id.n")
    answers = answers.withColumn("r", F.row_number().over(Window.partitionBy("query").orderBy(F.desc("score"), F.asc_nulls_last("vec_id")))).where(F.col("r") <= most).drop("r")
    out = asking.join(answers, "query").where(~F.col("vec_id").eqNullSafe(F.col("query_id"))).withColumn("_", F.explode(F.expr(f"sequence(1, cast(least(n * asked, {k}) as int))")))
    out = out.withColumn("rank", F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), F.asc_nulls_last("vec_id")))).where(F.col("rank") <= k)
    return out.select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")


def op5_approximation_file(spark, sf_dir):
    return top_k(documents(spark, sf_dir, "embeddings"), F.col("vec_id") % 100 == 0)


ORACLE_OP5 = """
WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(1024 * CAST(x AS DOUBLE)) AS BIGINT)) AS e FROM embeddings
           WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR isnan(x) OR isinf(x))) = 0),
p AS (SELECT q.vec_id AS query_id, c.vec_id, CAST(list_sum(list_transform(range(1, least(len(q.e), len(c.e)) + 1), lambda i: q.e[i] * c.e[i])) AS BIGINT) AS score
      FROM v q JOIN v c ON q.vec_id % 100 = 0 AND q.vec_id IS DISTINCT FROM c.vec_id)
SELECT query_id, CAST(r AS INTEGER) AS rank, vec_id, score
FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS r FROM p) WHERE r <= 10
"""
