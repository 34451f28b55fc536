"""Gains on a graph that is packed once into blobs: a round sends groups of keys to the blobs, not edges to each other.

A blob holds owners (queries, or objects with their neighbours) whole, members as places in the sorted keys.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from twotier.sources.tables import saved

#: Keys up to which their groups are broadcast, edges of a task and of a blob, and numbers that are worked on at once.
MOST_KEYS, EDGES, BLOB, SLICE = 8_000_000, 2_000_000, 500_000, 4_000_000

_INTS = ("int", "bigint")


def pack(a: np.ndarray) -> bytes:
    """Whole numbers from 0 in as few bytes as the largest takes, with a first byte that says how many."""
    kind = np.min_scalar_type(int(a.max()) if len(a) else 0)
    return bytes([kind.itemsize]) + a.astype(kind).tobytes()


def unpack(x: pa.Scalar) -> np.ndarray:
    raw = x.as_buffer().to_pybytes()
    return np.frombuffer(raw, f"u{raw[0]}", offset=1)


def _starts(sorted_: np.ndarray) -> np.ndarray:
    return np.append(0, np.flatnonzero(sorted_[1:] != sorted_[:-1]) + 1) if len(sorted_) else np.empty(0, np.int64)


def _ranges(starts: np.ndarray, lens: np.ndarray) -> np.ndarray:
    """All places of the ranges, one after another."""
    return np.repeat(starts - np.append(0, np.cumsum(lens)[:-1]), lens) + np.arange(lens.sum())


def _places(keys: np.ndarray, wanted: np.ndarray) -> np.ndarray:
    at = np.minimum(np.searchsorted(keys, wanted), len(keys) - 1)
    return np.where(keys[at] == wanted, at, -1)


def blobs(batches: Iterator[pa.RecordBatch], keys: np.ndarray, own: bool) -> Iterator[pa.RecordBatch]:
    """A partition that holds owners whole, in blobs; ``own``: owners are keys too, and members have weights."""
    found = [b for b in batches if b.num_rows]
    if not found or not len(keys):
        return
    rows = pa.Table.from_batches(found)
    del found
    member = _places(keys, rows.column("member").to_numpy().astype(np.int64, copy=False))
    owner = rows.column("owner").combine_chunks().dictionary_encode()
    names, owner = owner.dictionary, owner.indices.fill_null(-1).to_numpy()
    if not own and len(loose := member[(owner < 0) & (member >= 0)]):  # no query is told from others; scores count one
        yield pa.RecordBatch.from_pydict({"members": [pack(loose)], "lens": [pack(np.array([len(loose)]))], "owners": [b"none"], "w": pa.array([None], pa.binary())})
    if own:
        named = _places(keys, names.to_numpy(zero_copy_only=False).astype(np.int64, copy=False))
        owner = named[owner]
    kept = np.flatnonzero((member >= 0) & (owner >= 0))
    order = kept[np.argsort(owner[kept], kind="stable")]
    owner, member = owner[order], member[order]
    w = rows.column("w").to_numpy()[order].astype(np.int64) if own else None
    del rows
    starts = _starts(owner)
    lens = np.diff(np.append(starts, len(owner)))
    blob = starts // BLOB
    cuts = np.append(_starts(blob), len(starts))
    for a, b in zip(cuts[:-1], cuts[1:], strict=True):
        at = slice(starts[a], starts[b] if b < len(starts) else len(owner))
        yield pa.RecordBatch.from_pydict({
            "members": [pack(member[at])], "lens": [pack(lens[a:b])],
            "owners": [pack(owner[starts[a:b]])] if own else pa.array([None], pa.binary()), "w": [w[at].tobytes()] if own else pa.array([None], pa.binary()),
        })


def _tally(members: np.ndarray, lens: np.ndarray, group: np.ndarray, groups: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Owner, group and number of members for each group an owner touches, and for each member how many share its group."""
    key = np.repeat(np.arange(len(lens), dtype=np.int64) * groups, lens) + group[members]
    order = np.argsort(key, kind="stable")
    key = key[order]
    starts = _starts(key)
    n = np.diff(np.append(starts, len(key)))
    same = np.empty(len(key), np.int64)
    same[order] = np.repeat(n, n)
    return key[starts] // groups, key[starts] % groups, n, same


def ask(batches: Iterator[pa.RecordBatch], group: np.ndarray, groups: int, blocks: int) -> Iterator[pa.RecordBatch]:
    """For each block of keys: the members there of each query, how many share their group, and the query's groups with counts."""
    for batch in batches:
        for m, n, none in zip(batch.column("members"), batch.column("lens"), batch.column("owners"), strict=True):
            if none.is_valid:
                continue
            members, lens = unpack(m).astype(np.int64), unpack(n).astype(np.int64)
            owner, to, count, same = _tally(members, lens, group, groups)
            first = np.append(0, np.cumsum(np.bincount(owner, minlength=len(lens))))
            query, block = np.repeat(np.arange(len(lens)), lens), members % blocks
            order = np.argsort(block, kind="stable")
            cuts = np.searchsorted(block[order], np.arange(blocks + 1))
            for b in range(blocks):
                at = order[cuts[b] : cuts[b + 1]]
                if not len(at):
                    continue
                starts = _starts(query[at])
                asked = query[at][starts]
                size = first[asked + 1] - first[asked]
                places = _ranges(first[asked], size)
                sent = {"members": members[at] // blocks, "same": same[at], "lens": np.diff(np.append(starts, len(at))), "groups": to[places], "counts": count[places], "sizes": size}
                yield pa.RecordBatch.from_pydict({"block": pa.array([b], pa.int32())} | {c: [pack(x)] for c, x in sent.items()})


_ASKED = "block int, members binary, same binary, lens binary, groups binary, counts binary, sizes binary"


def answer(batches: Iterator[pa.RecordBatch], keys: np.ndarray, group: np.ndarray, groups: int, blocks: int, p: float, kind: pa.DataType) -> Iterator[pa.RecordBatch]:
    """``key, cur, best, gain`` of the blocks in a partition that holds blocks whole; ties go to the smaller group."""
    parts: dict[int, np.ndarray] = {}
    own: dict[int, np.ndarray] = {}
    for batch in batches:
        for i, b in enumerate(batch.column("block").to_pylist()):
            members, same, lens, to, count, sizes = (unpack(batch.column(c)[i]) for c in ("members", "same", "lens", "groups", "counts", "sizes"))
            if b not in parts:
                parts[b], own[b] = np.zeros((-(-(len(keys) - b) // blocks), groups)), np.zeros(-(-(len(keys) - b) // blocks))
            flat, lens, sizes = parts[b].reshape(-1), lens.astype(np.int64), sizes.astype(np.int64)
            members, to = members.astype(np.int64), to.astype(np.int64)
            own[b] += np.bincount(members, p * np.power(1 - p, same.astype(np.float64) - 1) - p, len(own[b]))
            won = p * (1 - np.power(1 - p, count.astype(np.float64)))
            if 2 * len(to) >= groups * len(lens):  # well filled: whole rows of groups are summed
                wide = np.zeros((len(lens), groups))
                wide[np.repeat(np.arange(len(lens)), sizes), to] = won
                query, order, step = np.repeat(np.arange(len(lens)), lens), np.argsort(members, kind="stable"), max(1, SLICE // groups)
                for k in range(0, len(order), step):
                    at = order[k : k + step]
                    starts = _starts(members[at])
                    parts[b][members[at][starts]] += np.add.reduceat(wide[query[at]], starts, axis=0)
                continue
            first, size = np.repeat(np.cumsum(sizes) - sizes, lens), np.repeat(sizes, lens)
            made, at = np.cumsum(size), 0
            while at < len(members):
                end = max(at + 1, int(np.searchsorted(made, (made[at - 1] if at else 0) + SLICE, side="right")))
                places = _ranges(first[at:end], size[at:end])
                cells = np.repeat(members[at:end] * groups, size[at:end]) + to[places]
                if 4 * len(cells) > len(flat):
                    flat += np.bincount(cells, won[places], len(flat))
                else:
                    np.add.at(flat, cells, won[places])
                at = end
    for b, rows in parts.items():
        name, here = np.arange(b, len(keys), blocks), np.arange(len(rows))
        cur = group[name]
        np.round(rows, 9, out=rows)
        rows[here, cur] = 0
        to = rows.argmax(axis=1)
        top = rows[here, to]
        hit = np.flatnonzero(top > 0)
        yield _moves(keys[name[hit]], cur[hit], to[hit], np.round(own[b][hit] + top[hit], 6), kind)


def _moves(key: np.ndarray, cur: np.ndarray, to: np.ndarray, gain: np.ndarray, kind: pa.DataType) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(key).cast(kind), pa.array(cur.astype(np.int32)), pa.array(to.astype(np.int32)), pa.array(gain)], names=["key", "cur", "best", "gain"])


def touches(batches: Iterator[pa.RecordBatch], group: np.ndarray, groups: int) -> Iterator[pa.RecordBatch]:
    """``groups, queries``: what the queries of a partition touch in all."""
    for batch in batches:
        for m, n in zip(batch.column("members"), batch.column("lens"), strict=True):
            lens = unpack(n).astype(np.int64)
            key = np.sort(np.repeat(np.arange(len(lens), dtype=np.int64) * groups, lens) + group[unpack(m)])
            yield pa.RecordBatch.from_pydict({"groups": [len(_starts(key))], "queries": [len(lens)]})


def _weighed(batch: pa.RecordBatch) -> Iterator[tuple[np.ndarray, ...]]:
    for m, n, o, w in zip(*(batch.column(c) for c in ("members", "lens", "owners", "w")), strict=True):
        yield unpack(m), unpack(n).astype(np.int64), unpack(o), np.frombuffer(w.as_buffer(), np.int64)


def near(batches: Iterator[pa.RecordBatch], keys: np.ndarray, group: np.ndarray, groups: int, kind: pa.DataType) -> Iterator[pa.RecordBatch]:
    """``key, cur, best, gain`` of owners by the weights of their neighbours; ties go to the smaller group."""
    for batch in batches:
        for members, lens, owners, w in _weighed(batch):
            ends, at, most = np.cumsum(lens), 0, max(1, SLICE // groups)
            while at < len(lens):
                end = min(at + most, len(lens))
                edges = slice(ends[at] - lens[at], ends[end - 1])
                cells = np.repeat(np.arange(end - at) * groups, lens[at:end]) + group[members[edges]]
                tally = np.zeros((end - at) * groups, np.int64)
                np.add.at(tally, cells, w[edges])
                seen = np.zeros(len(tally), bool)
                seen[cells] = True
                here, cur = np.arange(end - at), group[owners[at:end]]
                tally, seen = tally.reshape(-1, groups), seen.reshape(-1, groups)
                own = tally[here, cur]
                seen[here, cur] = False
                rest = np.where(seen, tally, np.iinfo(np.int64).min)
                to = rest.argmax(axis=1)
                hit = np.flatnonzero(seen.any(axis=1))
                yield _moves(keys[owners[at:end][hit]], cur[hit], to[hit], rest[hit, to[hit]] - own[hit], kind)
                at = end


def inside(batches: Iterator[pa.RecordBatch], group: np.ndarray) -> Iterator[pa.RecordBatch]:
    """``same, total``: weights of edges inside groups, and of all."""
    for batch in batches:
        for members, lens, owners, w in _weighed(batch):
            yield pa.RecordBatch.from_pydict({"same": [int(w[group[members] == np.repeat(group[owners], lens)].sum())], "total": [int(w.sum())]})


class Packed:
    """A graph ``owner, member`` (and ``w``) of whole-number keys, packed for the keys of an assignment."""

    def __init__(self, graph: DataFrame, keys: np.ndarray, kind: str):
        self.kind, self.keys, self.spark = kind, keys, graph.sparkSession
        self.tasks = self.spark.sparkContext.defaultParallelism
        own, sent = "w" in graph.columns, self.spark.sparkContext.broadcast(keys)
        rows = graph.where("member is not null and owner is not null" if own else "member is not null")
        dealt = rows.repartition(max(self.tasks, rows.count() // EDGES), "owner")
        self.blobs = saved(dealt.mapInArrow(lambda b: blobs(b, sent.value, own), "members binary, lens binary, owners binary, w binary"), "packed")
        self.sent, self._groups = sent, (None, None, 0)  # of the last assignment

    @property
    def arrow(self) -> pa.DataType:
        return {"int": pa.int32(), "bigint": pa.int64()}[self.kind]

    def groups(self, assign: DataFrame, found: tuple[np.ndarray, np.ndarray] | None = None):
        """The broadcast groups of the keys, and how many groups there are; None if the keys are others."""
        if self._groups[0] is not assign:
            keys, group = found or collected(assign)
            if not np.array_equal(keys, self.keys):
                return None
            if self._groups[1] is not None:
                self._groups[1].unpersist()
            self._groups = assign, self.spark.sparkContext.broadcast(group), int(group.max()) + 1
        return self._groups[1:]

    def gains(self, assign: DataFrame, p: float) -> DataFrame:
        group, groups = self.groups(assign)
        blocks = min(len(self.keys), max(self.tasks, -(-len(self.keys) * groups // SLICE))) or 1
        keys, arrow, to = self.sent, self.arrow, f"key {self.kind}, cur int, best int, gain double"
        asked = self.blobs.mapInArrow(lambda b: ask(b, group.value, groups, blocks), _ASKED)
        return asked.repartition(blocks, "block").mapInArrow(lambda b: answer(b, keys.value, group.value, groups, blocks, p, arrow), to)

    def fanout(self, assign: DataFrame) -> float | None:
        group, groups = self.groups(assign)
        n = self.blobs.mapInArrow(lambda b: touches(b, group.value, groups), "groups long, queries long").agg(F.sum("groups"), F.sum("queries")).first()
        return n[0] / n[1] if n[1] else None

    def near(self, assign: DataFrame) -> DataFrame:
        (group, groups), keys, arrow = self.groups(assign), self.sent, self.arrow
        return self.blobs.mapInArrow(lambda b: near(b, keys.value, group.value, groups, arrow), f"key {self.kind}, cur int, best int, gain bigint")

    def locality(self, assign: DataFrame) -> float | None:
        group, _ = self.groups(assign)
        rows = self.blobs.mapInArrow(lambda b: inside(b, group.value), "same long, total long")
        return rows.agg(F.round(F.sum("same") / F.sum("total"), 6)).first()[0]


def collected(assign: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """Keys in order, with their groups."""
    rows = assign.select("key", F.col("group").cast("int").alias("group")).toArrow()
    keys, group = rows.column("key").to_numpy().astype(np.int64), rows.column("group").to_numpy().astype(np.int16)  # there are few groups
    order = np.argsort(keys)
    return keys[order], group[order]


def packed(held: tuple[DataFrame, Packed] | None, graph: DataFrame, rows, member: str, assign: DataFrame, most_groups: int) -> tuple[DataFrame, Packed] | None:
    """``graph`` with its packed form for the keys of ``assign``, made anew if either changed (``rows()`` gives ``owner, member``); None where it does not apply."""
    if held is not None and held[0] is graph and held[1]._groups[0] is assign:
        return held
    kinds = dict(graph.dtypes)
    if kinds[member] not in _INTS or dict(assign.dtypes)["key"] != kinds[member] or kinds.get("w", "bigint") not in _INTS:
        return None
    size = assign.agg(F.count(F.lit(1)), F.count("key"), F.count("group"), F.max("group"), F.min("group")).first()
    if not 0 < size[0] <= MOST_KEYS or size[0] != size[1] or size[0] != size[2] or size[3] >= most_groups or size[4] < 0:
        return None
    found = collected(assign)
    if held is not None and held[0] is graph and held[1].groups(assign, found):
        return held
    if (found[0][1:] == found[0][:-1]).any():
        return None
    made = Packed(rows(), found[0], kinds[member])
    made.groups(assign, found)
    return graph, made
