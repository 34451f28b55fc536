"""Records read together, counted in tasks that hold all pairs of some records: members are shuffled, their pairs are not."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Rows that a task takes, pairs that a block of records should have, and pairs that are made at once.
ROWS, PAIRS, SLICE = 1_000_000, 16_000_000, 4_000_000

_SCHEMA = "block int, wide boolean, ids binary, flags binary, lens binary"


def _block(ids: np.ndarray, blocks: int) -> np.ndarray:
    mixed = ids.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    return ((mixed >> np.uint64(33)) % np.uint64(blocks)).astype(np.int32)


def _ranges(starts: np.ndarray, lens: np.ndarray) -> np.ndarray:
    """All places of the ranges, one after another."""
    return np.repeat(starts - np.append(0, np.cumsum(lens)[:-1]), lens) + np.arange(lens.sum())


def deal(batches: Iterator[pa.RecordBatch], blocks: int) -> Iterator[pa.RecordBatch]:
    """A partition that holds groups whole, as what each block of smaller members needs: sorted members from its first one on.

    A flag says whether a member is the block's own (1), its part (2), and whether pairs of equal parts count (4).
    """
    found = [b for b in batches if b.num_rows]
    if not found:
        return
    rows = pa.Table.from_batches(found)
    del found
    group = rows.column("group").combine_chunks().dictionary_encode().indices.to_numpy().astype(np.int64)
    lo, hi, part, ids = (rows.column(c).to_numpy() for c in ("_lo", "_hi", "_p", "member"))
    del rows
    most = int(hi.max()) + 1
    group = (group * most + lo) * most + hi
    order = np.lexsort((ids, group))
    group, ids, block = group[order], ids[order].astype(np.int64), _block(ids[order], blocks)
    flags = (np.where(part == hi, 2, 0) + np.where(lo == hi, 4, 0)).astype(np.uint8)[order]
    first = np.append(0, np.flatnonzero(group[1:] != group[:-1]) + 1)
    ends = np.repeat(np.append(first[1:], len(ids)), np.diff(np.append(first, len(ids))))
    del group, order, lo, hi, part
    wide = bool(ids.min() < 0 or ids.max() >= 1 << 32)
    mine = np.flatnonzero(ends - np.arange(len(ids)) > 1)  # the last of a group is never the smaller one
    mine = mine[np.argsort(block[mine], kind="stable")]
    cuts = np.searchsorted(block[mine], np.arange(blocks + 1))
    for b in range(blocks):
        own = mine[cuts[b] : cuts[b + 1]]
        if not len(own):
            continue
        heads = own[np.append(True, ends[own[1:]] != ends[own[:-1]])]
        lens = ends[heads] - heads
        at = _ranges(heads, lens)
        sent = flags[at] | (block[at] == b)
        yield pa.RecordBatch.from_pydict({"block": pa.array([b], pa.int32()), "wide": [wide], "ids": [ids[at].astype(np.int64 if wide else np.uint32).tobytes()], "flags": [sent.tobytes()], "lens": [lens.astype(np.int32).tobytes()]})


def count(batches: Iterator[pa.RecordBatch], least: int, kind: pa.DataType) -> Iterator[pa.RecordBatch]:
    """``src, dst, w`` of the pairs in a partition that holds blocks whole."""
    ids, flags, lens = [], [], []
    for batch in batches:
        for wide, i, f, n in zip(*(batch.column(c) for c in ("wide", "ids", "flags", "lens")), strict=True):
            ids.append(np.frombuffer(i.as_buffer(), np.int64 if wide.as_py() else np.uint32))
            flags.append(np.frombuffer(f.as_buffer(), np.uint8))
            lens.append(np.frombuffer(n.as_buffer(), np.int32))
    if not ids:
        return
    names = None
    if any(x.dtype == np.int64 for x in ids):  # ranks take half of a key
        names, codes = np.unique(np.concatenate([x.astype(np.int64) for x in ids]), return_inverse=True)
        ids = [codes]
    ids, flags, lens = np.concatenate(ids).astype(np.uint32, copy=False), np.concatenate(flags), np.concatenate(lens).astype(np.int64)
    ends = np.cumsum(lens)
    own = np.flatnonzero(flags & 1)
    after = ends[np.searchsorted(ends, own, side="right")] - own - 1
    order = np.argsort(ids[own], kind="stable")
    own, after = own[order], after[order]
    made, src = np.cumsum(after), ids[own]
    last = np.append(np.flatnonzero(src[1:] != src[:-1]) + 1, len(src))  # slices end with a member
    start = 0
    while start < len(own):
        base = made[start - 1] if start else 0
        stop = last[min(max(np.searchsorted(made[last - 1], base + SLICE, side="right") - 1, np.searchsorted(last, start, side="right")), len(last) - 1)]
        one = np.repeat(own[start:stop], after[start:stop])
        two = _ranges(own[start:stop] + 1, after[start:stop])
        start = stop
        kept = ((flags[one] & 4) > 0) | (((flags[one] ^ flags[two]) & 2) > 0)
        kept &= ids[one] != ids[two]
        keys = np.sort((ids[one[kept]].astype(np.uint64) << np.uint64(32)) | ids[two[kept]])
        if not len(keys):
            continue
        firsts = np.append(0, np.flatnonzero(keys[1:] != keys[:-1]) + 1)
        n = np.diff(np.append(firsts, len(keys)))
        hit = n >= least
        keys, n = keys[firsts[hit]], n[hit]
        a, b = (keys >> np.uint64(32)).astype(np.int64), (keys & np.uint64(0xFFFFFFFF)).astype(np.int64)
        a, b = (names[a], names[b]) if names is not None else (a, b)
        for k in range(0, len(n), 100_000):
            yield pa.RecordBatch.from_arrays([pa.array(a[k : k + 100_000]).cast(kind), pa.array(b[k : k + 100_000]).cast(kind), pa.array(n[k : k + 100_000].astype(np.int64))], names=["src", "dst", "w"])


def counted(dealt: DataFrame, rows: int, pairs: int, least: int, kind: str) -> DataFrame:
    """``src < dst, w`` of at least ``least``; ``dealt(group, _lo, _hi, _p, member)`` has the members of a group, whole or in two of its parts."""
    tasks = dealt.sparkSession.sparkContext.defaultParallelism
    blocks = max(2 * tasks, -(-pairs // PAIRS))
    arrow = {"int": pa.int32(), "bigint": pa.int64()}[kind]
    sent = dealt.repartition(max(tasks, -(-rows // ROWS)), "group", "_lo", "_hi").mapInArrow(lambda b: deal(b, blocks), _SCHEMA)
    return sent.repartition(blocks, "block").mapInArrow(lambda b: count(b, least, arrow), f"src {kind}, dst {kind}, w bigint")
