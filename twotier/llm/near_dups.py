"""Near duplicates by b-bit MinHash signatures and a multi-index Hamming join.

A document's set holds its distinct five-word shingles. Documents with equal sets form a class and are one node from
then on. A node's signature has ``VALUES`` minima of ``BITS`` bits. Two sets of Jaccard similarity 3/4 differ in a
quarter of the minima on average; the threshold ``DISTANCE`` leaves more than four standard deviations of room. The
signature is split into ``CHUNKS`` chunks. With at most ``DISTANCE`` differing values some chunk differs in at most
``DISTANCE // CHUNKS`` values, so every node is indexed under each chunk with each choice of so many values left out:
all pairs within the threshold meet under some key.

Pairs that meet are judged by exact means only. Each node has a parity bitmap of its set, as long as its size asks for:
the bits in which two bitmaps differ are at most the elements in which the sets differ, and a similarity of 3/4 allows a
seventh of both sizes. What the bitmaps do not rule out is confirmed on the full sets, so no linked pair that meets is lost.

A key may hold very many nodes, so pairs are not simply emitted. First each node is compared with the smallest node of
its key only, which settles groups of copies; connected components are formed; then ``ROUNDS`` times each node outside
of the largest component of its key is linked with the closest node of another component, and at last every remaining
pair between components is compared, in blocks of bounded size. A pair is looked at under the first key that both nodes
share and under no other. A pair inside a component need not be tested: it cannot change the components.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from twotier.llm.common import Scratch, documents, durable, lean, maybe_in

WIDTH = 5  # words of a shingle
VALUES, BITS, CHUNKS, DISTANCE = 64, 20, 16, 31
#: Bytes of a text hashed at once, and of the longest word that is hashed with others.
SLICE, LONG = 1 << 16, 255
#: Which values of the signature each key holds.
KEPT = [tuple(c * (VALUES // CHUNKS) + i for i in range(VALUES // CHUNKS) if i not in out) for c in range(CHUNKS) for out in combinations(range(VALUES // CHUNKS), DISTANCE // CHUNKS)]
SLOT_BITS = (len(KEPT) - 1).bit_length()
#: Bits of a bitmap for each element of the set (a power of two is taken), and the bounds of its length.
SPARSE, LEAST_BITS, MOST_BITS = 4, 64, 1 << 15
#: Nodes of one key that a task compares at once, and bytes of bitmaps.
BLOCK, AT_ONCE = 4096, 1 << 25
#: Nodes up to which keys are compared together with others.
FEW = 64
#: Rounds of closest pairs before all remaining ones.
ROUNDS = 2

_M1, _M2 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * _M1
    x = (x ^ (x >> np.uint64(27))) * _M2
    return x ^ (x >> np.uint64(31))


_BASE = 0x9E3779B97F4A7C15
_UP, _DOWN = (np.cumprod(np.append(np.uint64(1), np.full(SLICE + LONG, base % (1 << 64), np.uint64)), dtype=np.uint64) for base in (_BASE, pow(_BASE, -1, 1 << 64)))
_POWERS = _UP[1 : WIDTH + 1]
_SPACE = np.isin(np.arange(256), list(b" \t\n\x0b\x0c\r"))


def word_hashes(raw: bytes) -> np.ndarray:
    """A hash of each word, all at once by sums over prefixes; long words are hashed one by one."""
    import xxhash

    data = np.frombuffer(raw, np.uint8)
    edges = np.flatnonzero(np.diff(np.concatenate(([True], _SPACE[data], [True]))))
    starts, stops = edges[::2], edges[1::2]
    sizes = stops - starts
    out = np.empty(len(starts), np.uint64)
    for at in range(0, len(data), SLICE):
        lo, hi = np.searchsorted(starts, (at, at + SLICE))
        mine = np.arange(lo, hi)[sizes[lo:hi] <= LONG]
        if len(mine):
            piece = data[at : stops[mine[-1]]]
            sums = np.zeros(len(piece) + 1, np.uint64)
            np.cumsum((piece.astype(np.uint64) + np.uint64(1)) * _DOWN[: len(piece)], out=sums[1:], dtype=np.uint64)
            out[mine] = (sums[stops[mine] - at] - sums[starts[mine] - at]) * _UP[starts[mine] - at]
    out = _mix(out + sizes.astype(np.uint64) * _M1)
    for i in np.flatnonzero(sizes > LONG).tolist():
        out[i] = xxhash.xxh3_64_intdigest(raw[starts[i] : stops[i]])
    return out


def shingles(text: str | None) -> np.ndarray:
    """Distinct hashed shingles in ascending order; with fewer words than a shingle has, the whole sequence; without words, none."""
    hashes = _mix(word_hashes((text or "").encode("utf-8", "replace").lower()))
    n = len(hashes)
    if n < WIDTH:
        return _mix((hashes * _POWERS[:n]).sum(keepdims=True) + np.uint64(n)) if n else hashes
    out = np.zeros(n - WIDTH + 1, np.uint64)
    for i in range(WIDTH):
        out += hashes[i : n - WIDTH + 1 + i] * _POWERS[i]
    return np.unique(_mix(out))


def node_of(s: np.ndarray) -> int:
    """The class of a set: a hash that does not depend on order."""
    a, b = _mix(s + np.uint64(1)).sum(keepdims=True), _mix(s ^ np.uint64(0x5851F42D4C957F2D)).sum(keepdims=True)
    return int(_mix(a * np.uint64(3) + b * np.uint64(5) + np.uint64(len(s))).view(np.int64)[0])


_A = _mix(np.arange(1, VALUES + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)) | np.uint64(1)
_B = _mix(np.arange(1001, VALUES + 1001, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15))


def signature(s: np.ndarray) -> np.ndarray:
    low = np.full(VALUES, np.iinfo(np.uint64).max, np.uint64)
    for i in range(0, len(s), 512):
        np.minimum(low, (s[i : i + 512, None] * _A + _B).min(axis=0), out=low)
    return ((_mix(low) >> np.uint64(12)) & np.uint64((1 << BITS) - 1)).astype(np.int32)


def bitmap(s: np.ndarray) -> bytes:
    """Parity of the elements under each value of their lowest bits; half as long a bitmap is its two halves by exclusive or."""
    bits = min(MOST_BITS, max(LEAST_BITS, 1 << (SPARSE * len(s) - 1).bit_length()))
    return np.packbits((np.bincount((s & np.uint64(bits - 1)).astype(np.int64), minlength=bits) & 1).astype(np.uint8)).tobytes()


def folded(rows: np.ndarray, width: int) -> np.ndarray:
    while rows.shape[1] > width:
        half = rows.shape[1] // 2
        rows = rows[:, :half] ^ rows[:, half:]
    return rows


def row_keys(doc_id: Column, text: Column) -> tuple[Column, Column]:
    """128 bits that name a row by its id (or that it has none) and its text; only repeated rows share them."""
    return F.xxhash64(doc_id.isNull(), doc_id, text), F.xxhash64(F.lit(1), doc_id.isNull(), doc_id, text)


def sketches(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, one, two, n_shingles, node, signature, bitmap`` of every row (the last three null for an empty set)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in lean(batches):  # ids stay in Arrow: pandas makes a column with a null a float one
            sizes, nodes, signatures, bitmaps = [], [], [], []
            for text in batch.column("text"):
                s = shingles(text.as_py())
                sizes.append(len(s))
                nodes.append(node_of(s) if len(s) else None)
                signatures.append(signature(s) if len(s) else None)
                bitmaps.append(bitmap(s) if len(s) else None)
            columns = [*(batch.column(c) for c in ("doc_id", "one", "two")), pa.array(sizes, pa.int64()), pa.array(nodes, pa.int64()), pa.array(signatures, pa.list_(pa.int32())), pa.array(bitmaps, pa.binary())]
            yield pa.RecordBatch.from_arrays(columns, names=["doc_id", "one", "two", "n_shingles", "node", "signature", "bitmap"])

    doc, text = F.col(id_col).cast("long"), F.col(text_col).cast("string")
    one, two = row_keys(doc, text)
    rows = docs.select(doc.alias("doc_id"), text.alias("text"), one.alias("one"), two.alias("two"))
    return rows.mapInArrow(run, "doc_id long, one long, two long, n_shingles long, node long, signature array<int>, bitmap binary")


def index_keys(nodes: DataFrame) -> DataFrame:
    """``key, node``: every chunk of the signature with every choice of values left out; the lowest bits of a key are its slot in ``KEPT``."""
    keys = [F.shiftleft(F.xxhash64(F.lit(slot), *[F.col("signature")[i] for i in kept]), SLOT_BITS).bitwiseOR(F.lit(slot).cast("long")) for slot, kept in enumerate(KEPT)]
    return nodes.where("node is not null").select(F.explode(F.array(*keys)).alias("key"), "node")


def slot_of(key: str) -> Column:
    return F.col(key).bitwiseAND(F.lit((1 << SLOT_BITS) - 1).cast("long")).cast("int")


def ends_of(pairs: DataFrame) -> DataFrame:
    return pairs.select(F.col("a").alias("node")).union(pairs.select(F.col("b").alias("node")))


def not_apart(pairs: DataFrame, nodes: DataFrame) -> DataFrame:
    """Pairs ``a, b`` of which the bitmaps allow a similarity of 3/4; ``pairs`` is a table. Few nodes are in pairs, so a filter keeps most bitmaps from being shuffled."""

    def near(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for x in lean(batches):
            hit = []
            for one, two, most in zip(x["x"], x["y"], x["most"], strict=True):
                one, two = sorted((one, two), key=len)
                if len(one) < len(two):
                    two = folded(np.frombuffer(two, np.uint8)[None, :], len(one)).tobytes()
                hit.append(7 * (int.from_bytes(one, "big") ^ int.from_bytes(two, "big")).bit_count() <= most)
            yield x.loc[np.array(hit, bool), ["a", "b"]]

    nodes = maybe_in(nodes.select("node", "bitmap", "n_shingles"), "node", ends_of(pairs))
    one = nodes.select(F.col("node").alias("a"), F.col("bitmap").alias("x"), F.col("n_shingles").alias("m"))
    two = nodes.select(F.col("node").alias("b"), F.col("bitmap").alias("y"), F.col("n_shingles").alias("n"))
    both = pairs.join(one, "a").join(two, "b").where("4 * least(m, n) >= 3 * greatest(m, n)")
    return both.select("a", "b", "x", "y", (F.col("m") + F.col("n")).alias("most")).mapInPandas(near, "a long, b long")


def shingle_sets(docs: DataFrame, wanted: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``node, items`` for the nodes of ``wanted`` (``node, rep``): the sets of their first rows, by the key of a row.

    A filter of fixed size keeps most texts that are not wanted from being read into sets and shuffled; it drops none that is.
    """

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in lean(batches):
            sets = [shingles(t) for t in batch["text"]]
            yield pd.DataFrame({"row": batch["row"].to_numpy(), "found": [node_of(s) if len(s) else 0 for s in sets], "items": [s.view(np.int64) for s in sets]})

    doc, text = F.col(id_col).cast("long"), F.col(text_col).cast("string")
    rows = maybe_in(docs.select(doc.alias("doc_id"), text.alias("text"), row_keys(doc, text)[0].alias("row")), "row", wanted.select("rep"))
    # Rows of one text without an id share their key, however many they are.
    rows = rows.where("doc_id is not null").select("row", "text").unionByName(rows.where("doc_id is null").select("row", "text").dropDuplicates(["row"]))
    sets = rows.mapInPandas(run, "row long, found long, items array<long>")
    # A node has one first row; named together they are dealt as the join deals them, so sets are shuffled once.
    return sets.join(wanted, (F.col("found") == F.col("node")) & (F.col("row") == F.col("rep"))).select("node", "items", "rep").dropDuplicates(["node", "rep"]).drop("rep")


def confirmed(docs: DataFrame, pairs: DataFrame, reps: DataFrame, write=durable, **columns: str) -> DataFrame:
    """Pairs of which the sets' intersection is at least 3/4 of the union; a table made by ``write``."""
    with Scratch() as tmp:
        ends = ends_of(pairs).distinct()
        sets = tmp.durable(shingle_sets(docs, ends.join(reps, "node"), **columns), "near-sets")
        both = pairs.join(sets.select(F.col("node").alias("a"), F.col("items").alias("x")), "a").join(sets.select(F.col("node").alias("b"), F.col("items").alias("y")), "b")
        both = both.select("a", "b", F.size(F.array_intersect("x", "y")).alias("both"), (F.size("x") + F.size("y")).alias("sum"))
        return write(both.where(100 * F.col("both") >= 75 * (F.col("sum") - F.col("both"))).select("a", "b"), "near-edges")


def components(edges: DataFrame, write=durable) -> DataFrame:
    """``node, comp`` of every node with an edge: the smallest node reachable, by alternating large and small stars."""
    with Scratch() as tmp:
        now = tmp.durable(edges.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u <> v").distinct(), "near-stars")
        mark = None
        while True:
            ways = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
            least = ways.groupBy("u").agg(F.min("v").alias("m")).select(F.col("u").alias("w"), F.least("u", "m").alias("m"))
            large = ways.join(least, F.col("u") == F.col("w")).where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
            least = large.groupBy("u").agg(F.min("v").alias("m")).withColumnRenamed("u", "w")
            small = large.join(least, F.col("u") == F.col("w")).select(F.explode(F.array(F.struct("u", F.col("m").alias("v")), F.struct(F.col("v").alias("u"), F.col("m").alias("v")))).alias("e"))
            after = tmp.durable(small.select("e.u", "e.v").where("u <> v").distinct(), "near-stars")
            tmp.drop(now)
            now = after
            seen = now.agg(F.count(F.lit(1)), F.bit_xor(F.xxhash64("u", "v"))).first()
            if seen == mark:
                break
            mark = seen
        return write(now.select(F.col("u").alias("node"), F.col("v").alias("comp")).union(now.select(F.col("v"), F.col("v")).distinct()), "near-components")


def mixed_keys(index: DataFrame, comps: DataFrame) -> DataFrame:
    """``key, slot, node, comp, parts`` of the keys that hold several components."""
    rows = index.join(comps, "node", "left").withColumn("comp", F.coalesce("comp", "node"))
    mixed = rows.groupBy("key").agg(F.min("comp").alias("lo"), F.max("comp").alias("hi"), F.count(F.lit(1)).alias("n")).where("lo <> hi").select(F.col("key").alias("k"), F.expr(f"cast((n + {BLOCK - 1}) div {BLOCK} as int)").alias("parts"))
    return rows.join(mixed, F.col("key") == F.col("k")).select("key", "slot", "node", "comp", "parts")


class Block:
    """Rows of some keys, with those of one key together: nodes under a key, or two parts of the nodes of a popular key."""

    def __init__(self, rows: pd.DataFrame, starts: np.ndarray):
        self.node, self.comp, self.size, self.part, self.slot = (rows[c].to_numpy() for c in ("node", "comp", "n_shingles", "part", "slot"))
        self.starts, self.stops = starts, np.append(starts[1:], len(rows))
        self.halves = rows["one"].to_numpy() != rows["two"].to_numpy()
        self.signatures = np.concatenate(rows["signature"].to_list()).reshape(len(rows), VALUES)
        bitmaps = rows["bitmap"].to_list()
        self.length = np.array([len(b) for b in bitmaps])
        self.raw, self.place = {}, np.zeros(len(rows), np.int64)
        for n in np.unique(self.length).tolist():
            at = np.flatnonzero(self.length == n)
            self.place[at] = np.arange(len(at))
            self.raw[n] = np.frombuffer(b"".join([bitmaps[i] for i in at]), np.uint64).reshape(len(at), -1)

    def owned(self, x: np.ndarray, y: np.ndarray) -> np.ndarray:
        """Whether the key of the rows is the first that both nodes have."""
        same = self.signatures[x] == self.signatures[y]
        out = np.zeros(len(x), bool)
        todo = np.arange(len(x))
        for slot, kept in enumerate(KEPT):
            shared = same[todo][:, kept].all(axis=1)
            out[todo[shared]] = self.slot[x[todo[shared]]] == slot
            todo = todo[~shared]
            if not len(todo):
                break
        return out

    def few(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Rows ``x``, ``y`` that may be linked, in different components, and how far they are apart; of all keys with at most ``FEW`` rows."""
        sizes = self.stops - self.starts
        group = np.repeat(np.where(sizes <= FEW, np.arange(len(sizes)), -1 - np.arange(len(sizes))), sizes)
        xs, ys = [], []
        for step in range(1, min(FEW, len(group))):
            x = np.flatnonzero((group[:-step] == group[step:]) & (group[step:] >= 0))
            if not len(x):
                break
            y = x + step
            hit = (self.comp[x] != self.comp[y]) & (4 * np.minimum(self.size[x], self.size[y]) >= 3 * np.maximum(self.size[x], self.size[y]))
            xs.append(x[hit])
            ys.append(y[hit])
        x, y = (np.concatenate(v) if v else np.empty(0, np.int64) for v in (xs, ys))
        far = np.full(len(x), np.inf)
        for n in self.raw:
            for m in (n // 2, n, 2 * n):  # sizes differ by a third at most
                at = np.flatnonzero((self.length[x] == n) & (self.length[y] == m))
                width = min(n, m) // 8
                for k in range(0, len(at), step := max(1, AT_ONCE // (8 * max(1, n, m)))):
                    i = at[k : k + step]
                    differ = np.bitwise_count(folded(self.raw[n][self.place[x[i]]], width) ^ folded(self.raw[m][self.place[y[i]]], width)).sum(axis=1, dtype=np.int64)
                    far[i] = differ / (self.size[x[i]] + self.size[y[i]])
        hit = 7 * far <= 1
        x, y, far = x[hit], y[hit], far[hit]
        keep = self.owned(x, y)
        return x[keep], y[keep], far[keep]

    def many(self, lo: int, hi: int) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """The same of the rows ``lo`` to ``hi`` of one key; rows of its largest component are not compared among themselves."""
        kinds, times = np.unique(self.comp[lo:hi], return_counts=True)
        asks = self.comp != kinds[times.argmax()]
        here = np.arange(lo, hi)
        for n in self.raw:
            for m in (n // 2, n, 2 * n):
                xs, ys = here[(self.length[lo:hi] == n) & asks[lo:hi]], here[self.length[lo:hi] == m]
                if not len(xs) or not len(ys):
                    continue
                one, two = folded(self.raw[n][self.place[xs]], min(n, m) // 8), folded(self.raw[m][self.place[ys]], min(n, m) // 8)
                step = max(1, AT_ONCE // two.nbytes)
                for i in range(0, len(xs), step):
                    x = xs[i : i + step, None]
                    differ = np.bitwise_count(one[i : i + step, None, :] ^ two[None, :, :]).sum(axis=2, dtype=np.int32)
                    both = self.size[x] + self.size[ys]
                    hit = (7 * differ <= both) & (self.comp[x] != self.comp[ys]) & (~asks[ys] | (x < ys))
                    if self.halves[lo]:
                        hit &= self.part[x] != self.part[ys]
                    a, b = np.nonzero(hit)
                    far, a, b = differ[a, b] / both[a, b], xs[a + i], ys[b]
                    keep = self.owned(a, b)
                    yield a[keep], b[keep], far[keep]

    def pairs(self, closest: bool) -> Iterator[pd.DataFrame]:
        best, with_whom = np.full(len(self.node), np.inf), np.zeros(len(self.node), np.int64)

        def found() -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
            yield self.few()
            for lo, hi in zip(self.starts.tolist(), self.stops.tolist(), strict=True):
                if hi - lo > FEW:
                    yield from self.many(lo, hi)

        for x, y, far in found():
            if closest:
                order = np.lexsort((-far, x))  # the nearest comes last and stays
                x, y, far = x[order], y[order], far[order]
                better = far < best[x]
                best[x[better]], with_whom[x[better]] = far[better], y[better]
            elif len(x):
                yield self._frame(x, y)
        if closest:
            x = np.flatnonzero(best < np.inf)
            yield self._frame(x, with_whom[x])

    def _frame(self, x: np.ndarray, y: np.ndarray) -> pd.DataFrame:
        return pd.DataFrame({"a": np.minimum(self.node[x], self.node[y]), "b": np.maximum(self.node[x], self.node[y])})


def pairs_between(index: DataFrame, comps: DataFrame, nodes: DataFrame, closest: bool, write=durable) -> DataFrame:
    """Pairs that may be linked of nodes under one key in different components: for each node outside of the key's largest component the closest other, or all.

    A key with more than ``BLOCK`` nodes is dealt into parts, and each pair of parts is a task's work of its own.
    What is compared is a table made by ``write``; a filter keeps most signatures of other nodes from being shuffled to it.
    """

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        rest = None
        columns = ["key", "slot", "one", "two"]
        for batch in lean(batches, 8192):
            batch = batch if rest is None or not len(rest) else pd.concat([rest, batch], ignore_index=True)
            about = batch[columns].to_numpy()
            starts = np.append(0, np.flatnonzero((about[1:] != about[:-1]).any(axis=1)) + 1) if len(batch) else np.zeros(1, np.int64)
            if starts[-1]:  # the last key may go on
                yield from Block(batch.iloc[: starts[-1]], starts[:-1]).pairs(closest)
            rest = batch.iloc[starts[-1] :]
        if rest is not None and len(rest):
            yield from Block(rest, np.zeros(1, np.int64)).pairs(closest)

    rows = write(mixed_keys(index, comps), "near-mixed")
    about = maybe_in(nodes.select(F.col("node").alias("w"), "signature", "bitmap", "n_shingles"), "w", rows.select("node"))
    rows = rows.join(about, F.col("node") == F.col("w"))
    rows = rows.withColumn("part", F.pmod(F.xxhash64("node"), F.col("parts")).cast("int")).withColumn("other", F.explode(F.expr("sequence(0, parts - 1)")))
    rows = rows.select("key", "slot", F.least("part", "other").alias("one"), F.greatest("part", "other").alias("two"), "part", "node", "comp", "n_shingles", "signature", "bitmap")
    rows = rows.repartition("key", "one", "two").sortWithinPartitions("key", "slot", "one", "two", "node")
    return rows.mapInPandas(run, "a long, b long").distinct()


def linked(docs: DataFrame, tmp: Scratch, id_col: str = "doc_id", text_col: str = "text") -> tuple[DataFrame, DataFrame, DataFrame]:
    """The rows' sketches, the nodes with their first rows (smallest id, none counts as the largest), and ``node, comp`` of the nodes with an edge."""
    columns = {"id_col": id_col, "text_col": text_col}
    rows = tmp.durable(sketches(docs, **columns), "near-sketches")
    first = F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "one", "two")).alias("first")
    about = F.first(F.struct("signature", "bitmap", "n_shingles")).alias("about")
    nodes = tmp.durable(rows.where("node is not null").groupBy("node").agg(first, about).select("node", "first", "about.*", F.col("first.one").alias("rep")), "near-nodes")
    reps = nodes.select("node", "rep")

    keys = index_keys(nodes).repartition("key")  # one exchange for both sides, as both read all of its columns
    leaders = keys.groupBy("key").agg(F.min("node").alias("leader"), F.count(F.lit(1)).alias("n")).where("n > 1").drop("n")
    # Every pair with a key's leader is tested here, so what is compared later needs no leader, and a key of two nodes is done.
    index = tmp.durable(keys.join(leaders, "key").where("node <> leader").withColumn("slot", slot_of("key")), "near-index")
    met = tmp.durable(index.select(F.col("leader").alias("a"), F.col("node").alias("b")).distinct(), "near-met")
    tested = tmp.durable(not_apart(met, nodes), "near-pairs")
    tmp.drop(met)
    edges = confirmed(docs, tested, reps, tmp.durable, **columns)
    comps = components(edges, tmp.durable)
    for k in range(ROUNDS + 1):
        pairs = tmp.durable(pairs_between(index, comps, nodes, k < ROUNDS, tmp.durable).join(tested, ["a", "b"], "left_anti"), "near-pairs")
        new = edges.limit(0) if pairs.isEmpty() else confirmed(docs, pairs, reps, tmp.durable, **columns)
        if not new.isEmpty():
            edges = edges.unionByName(new)
            comps = components(edges, tmp.durable)
        tested = tested.unionByName(pairs)
    tmp.drop(index)
    return rows, nodes, comps


def least_of(nodes: DataFrame, comps: DataFrame, tmp: Scratch, value: Column) -> DataFrame:
    """``node, least`` of every node: the least value of its component; a table, as are the components' values, so that joins of large ones can be split."""
    own = nodes.select("node", value.alias("own"))
    values = tmp.durable(own.join(comps, "node").groupBy("comp").agg(F.min("own").alias("least")), "near-values")
    named = own.join(comps.join(values, "comp").select("node", "least"), "node", "left")
    return tmp.durable(named.select("node", F.coalesce("least", "own").alias("least")), "near-least")


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, n_shingles, component_id, kept`` of every row.

    Rows without a word have an empty set and are linked with nothing. Rows with equal sets are always linked. Repeated
    rows are kept together, as they have one id; a null id counts as the largest. An empty table gives an empty result.
    """
    with Scratch() as tmp:
        rows, nodes, comps = linked(docs, tmp, id_col, text_col)
        found = least_of(nodes, comps, tmp, F.col("first.doc_id")).select("node", F.col("least").alias("component"))
        out = rows.join(found, "node", "left").withColumn("component_id", F.when(F.col("node").isNull(), F.col("doc_id")).otherwise(F.col("component")))
        return durable(out.select("doc_id", "n_shingles", "component_id", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(False)).alias("kept")), "near-result")


def drop_near_duplicates(docs: DataFrame) -> DataFrame:
    """One row of each component, columns as they were: the one of the smallest id (none counts as the largest), then of one text.

    Rows are told apart by id and text, so one id may stand for several texts. Of repeated rows any one stays. Rows
    without a word are in no component; of them only repeated ones with an id go.
    """
    with Scratch() as tmp:
        rows, nodes, comps = linked(docs, tmp)
        stays = least_of(nodes, comps, tmp, F.col("first")).select("node", F.col("least.one").alias("s1"), F.col("least.two").alias("s2"))
        judged = tmp.durable(rows.select("doc_id", "one", "two", "node").join(stays, "node", "left").select("doc_id", "one", "two", "node", F.coalesce((F.col("one") != F.col("s1")) | (F.col("two") != F.col("s2")), F.lit(False)).alias("gone")), "near-judged")
        gone = durable(judged.where("gone").select(F.col("one").alias("_one"), F.col("two").alias("_two")).distinct(), "near-gone")
        again = judged.where("not gone and (doc_id is not null or node is not null)").groupBy("one", "two").agg(F.count(F.lit(1)).alias("n")).where("n > 1")
        again = durable(again.select("one"), "near-repeated")

    one, two = row_keys(F.col("doc_id").cast("long"), F.col("text").cast("string"))
    named = docs.withColumns({"_one": one, "_two": two})
    # Only texts that are likely to go or to be repeated are shuffled to the keys that say so. An anti join would be moved
    # below the filter, where it takes every text; an outer join stays above.
    asked = gone.select("_one").union(again)
    alike = F.col("doc_id").isNotNull() | F.coalesce(F.col("text").cast("string"), F.lit("")).rlike(r"[^\x20\x09-\x0D]")
    some = maybe_in(named, "_one", asked)
    single = some.where(alike).dropDuplicates(["_one", "_two"]).join(gone.withColumn("_gone", F.lit(True)), ["_one", "_two"], "left").where("_gone is null")
    kept = maybe_in(named, "_one", asked, invert=True).unionByName(some.where(~alike)).unionByName(single.select(*named.columns))
    return kept.select(*docs.columns)


def op9_hamming_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(documents(spark, sf_dir))


#: Sets joined on their shingles, and everything reachable from every document.
ORACLE_OP9 = r"""
WITH RECURSIVE d AS MATERIALIZED (SELECT row_number() OVER () AS rid, doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
s AS MATERIALIZED (SELECT DISTINCT rid, md5(x) AS x FROM (SELECT rid, unnest(CASE WHEN len(w) < 5 THEN [array_to_string(w, ' ')] ELSE list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' ')) END) AS x FROM d WHERE len(w) > 0)),
n AS MATERIALIZED (SELECT rid, count(*) AS n FROM s GROUP BY rid),
e AS MATERIALIZED (SELECT a, b FROM (SELECT a.rid AS a, b.rid AS b, count(*) AS shared FROM s a JOIN s b ON a.x = b.x AND a.rid <> b.rid GROUP BY ALL) p JOIN n x ON x.rid = a JOIN n y ON y.rid = b WHERE 100 * shared >= 75 * (x.n + y.n - shared)),
r AS (SELECT rid AS a, rid AS b FROM d UNION SELECT r.a, e.b FROM r JOIN e ON e.a = r.b),
c AS (SELECT r.a AS rid, min(d.doc_id) AS component_id FROM r JOIN d ON d.rid = r.b GROUP BY r.a)
SELECT doc_id, CAST(coalesce(n, 0) AS BIGINT) AS n_shingles, component_id, coalesce(doc_id = component_id, false) AS kept FROM d JOIN c USING (rid) LEFT JOIN n USING (rid)
"""
