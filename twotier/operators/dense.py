"""Gains of the discounted fanout where queries read many records: rows of a dense matrix are summed instead of exploded."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Edges of a task, and numbers of a slice.
EDGES, SLICE = 2_000_000, 1 << 24


def _sums(rows: np.ndarray, record: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The first places of equal neighbours in ``record``, and the sums of their rows."""
    starts = np.append(0, np.flatnonzero(record[1:] != record[:-1]) + 1)
    return starts, np.add.reduceat(rows, starts, axis=0)


def partial_gains(batches: Iterator[pa.RecordBatch], p: float, groups: int) -> Iterator[pa.RecordBatch]:
    """``record, cur, own, parts`` of a partition that holds queries whole: what a record's queries here lose and win by group."""
    found = list(batches)
    if not sum(b.num_rows for b in found):
        return
    edges = pa.Table.from_batches(found)
    del found
    codes = {c: edges.column(c).combine_chunks().dictionary_encode() for c in ("query", "record")}
    query, record = (codes[c].indices.to_numpy() for c in ("query", "record"))
    cur = edges.column("cur").to_numpy()
    n = np.bincount(query.astype(np.int64) * groups + cur, minlength=len(codes["query"].dictionary) * groups).reshape(-1, groups)
    won = p * (1 - np.power(1 - p, n))
    order = np.argsort(record, kind="stable")
    query, record, cur = query[order], record[order], cur[order]
    own = p * np.power(1 - p, n[query, cur] - 1) - p
    step = max(1, SLICE // groups)
    for i in range(0, len(record), step):
        at = slice(i, i + step)
        starts, parts = _sums(won[query[at]], record[at])
        lost = np.add.reduceat(own[at], starts)
        for k in range(0, len(starts), 1024):
            some = starts[k : k + 1024]
            yield pa.RecordBatch.from_arrays(
                [codes["record"].dictionary.take(pa.array(record[at][some])), pa.array(cur[at][some]), pa.array(lost[k : k + 1024]), pa.ListArray.from_arrays(np.arange(0, (len(some) + 1) * groups, groups, dtype=np.int32), pa.array(parts[k : k + 1024].ravel()))],
                names=["record", "cur", "own", "parts"],
            )


def best_gains(batches: Iterator[pa.RecordBatch], groups: int) -> Iterator[pa.RecordBatch]:
    """``key, cur, best, gain`` from partial rows sorted by record; ties go to the smaller group."""

    def best(keys: pa.Array, cur: np.ndarray, own: np.ndarray, parts: np.ndarray) -> pa.RecordBatch:
        parts = np.round(parts, 9)
        parts[np.arange(len(cur)), cur] = 0
        to = parts.argmax(axis=1)
        top = parts[np.arange(len(cur)), to]
        hit = np.flatnonzero(top > 0)
        return pa.RecordBatch.from_arrays([keys.take(pa.array(hit)), pa.array(cur[hit]), pa.array(to[hit].astype(np.int32)), pa.array(np.round(own[hit] + top[hit], 6))], names=["key", "cur", "best", "gain"])

    rest = None
    for batch in batches:
        if not batch.num_rows:
            continue
        keys, cur, own, parts = batch.column("record"), batch.column("cur").to_numpy(), batch.column("own").to_numpy(), batch.column("parts").flatten().to_numpy().reshape(-1, groups)
        if rest is not None:  # the last record may go on
            keys, cur, own, parts = pa.concat_arrays([rest[0], keys]), np.append(rest[1], cur), np.append(rest[2], own), np.concatenate([rest[3], parts])
        code = keys.dictionary_encode().indices.to_numpy()
        starts, parts = _sums(parts, code)
        keys, cur, own = keys.take(pa.array(starts)), cur[starts], np.add.reduceat(own, starts)
        rest = keys[-1:], cur[-1:], own[-1:], parts[-1:]
        if len(cur) > 1:
            yield best(keys[:-1], cur[:-1], own[:-1], parts[:-1].copy())
    if rest is not None:
        yield best(rest[0], rest[1], rest[2], rest[3].copy())


def gains(graph: DataFrame, assign: DataFrame, p: float, groups: int, edges: int) -> DataFrame:
    tasks = max(graph.sparkSession.sparkContext.defaultParallelism, edges // EDGES)
    placed = graph.where("query is not null").select("query", "record").join(assign.select(F.col("key").alias("record"), F.col("group").cast("int").alias("cur")), "record")
    kind = dict(placed.dtypes)["record"]
    parts = placed.repartition(tasks, "query").mapInArrow(lambda rows: partial_gains(rows, p, groups), f"record {kind}, cur int, own double, parts array<double>")
    return parts.repartition("record").sortWithinPartitions("record").mapInArrow(lambda rows: best_gains(rows, groups), f"key {kind}, cur int, best int, gain double")
