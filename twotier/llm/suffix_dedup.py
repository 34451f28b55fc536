"""Repeated passages by longest-previous-factor arrays over distributed suffixes.

A position's longest previous factor is the longest string that starts there and also starts earlier; it is found next
to the position in suffix order, at the previous or next smaller position. A byte goes if a string of ``LENGTH`` bytes
covers it that starts elsewhere too, so it is only asked whether factors reach ``LENGTH``.

Suffixes are dealt by content: every window of ``LENGTH`` bytes is filed under the smallest hash of the strings of
``GRAMS[0]`` bytes in it, so equal windows meet under the same value wherever they stand. Neighbouring windows with their
value in one place form a run. A value that occurs once rules out its whole run; a run equal to another, as inside of any
longer repeat, needs no bytes either: equal are runs of equal hashes of 128 bits. Only where equal values stand in
different surroundings, at the ends of repeats, are the runs' bytes fetched, one for each distinct run, and put in suffix
order, where smaller positions next to each other decide.

A value with more distinct runs than a task should order is split: its windows are dealt anew by strings of the next
longer size, which reach further into the surroundings. The last size is the window itself, under which only equal
windows meet, so splitting ends whatever the text.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from twotier.llm.common import Scratch, documents, durable, lean, maybe_in

#: Bytes of a window, and of the strings by which windows are dealt: each next size splits the values that have too many runs.
LENGTH, GRAMS = 200, (50, 150, 190, 200)
#: Bytes of a text hashed at once, distinct runs of a value that one task puts in suffix order.
SLICE, ORDERED = 1 << 22, 250

_B1, _B2 = 0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F
_M1, _M2 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)
_powers: dict[int, np.ndarray] = {}


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * _M1
    x = (x ^ (x >> np.uint64(27))) * _M2
    return x ^ (x >> np.uint64(31))


def _power(base: int, n: int) -> np.ndarray:
    """Powers of an odd base modulo 2 ** 64, from the zeroth to the n-th at least."""
    known = _powers.get(base)
    if known is None or len(known) <= n:
        steps = np.full(max(n + 1, 1 << 16), base % (1 << 64), np.uint64)
        steps[0] = 1
        known = _powers[base] = np.cumprod(steps, dtype=np.uint64)
    return known


class Strings:
    """Hashes of any substring of ``raw`` in constant time."""

    def __init__(self, raw: np.ndarray, base: int):
        n = len(raw)
        self.up = _power(base, n)
        self.sums = np.zeros(n + 1, np.uint64)
        np.cumsum((raw.astype(np.uint64) + np.uint64(1)) * _power(pow(base, -1, 1 << 64), n)[:n], out=self.sums[1:], dtype=np.uint64)

    def hash(self, start: np.ndarray, stop: np.ndarray) -> np.ndarray:
        return _mix((self.sums[stop] - self.sums[start]) * self.up[start])

    def grams(self, k: int) -> np.ndarray:
        n = len(self.sums) - k
        return _mix((self.sums[k:] - self.sums[:n]) * self.up[:n])


def smallest(values: np.ndarray, width: int) -> np.ndarray:
    """Minimum of every ``width`` neighbours."""
    n = len(values)
    full = np.full(-(-n // width) * width, np.iinfo(np.uint64).max, np.uint64)
    full[:n] = values
    blocks = full.reshape(-1, width)
    forth = np.minimum.accumulate(blocks, axis=1).ravel()
    back = np.minimum.accumulate(blocks[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.minimum(back[: n - width + 1], forth[width - 1 : n])


def runs_of(raw: np.ndarray, gram: int = GRAMS[0]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Value, hash of the bytes, first window and number of windows of every run."""
    parts = []
    for at in range(0, max(0, len(raw) - LENGTH + 1), SLICE):
        piece = raw[at : at + SLICE + LENGTH - 1]
        one = Strings(piece, _B1)
        grams = one.grams(gram)
        low = smallest(grams, LENGTH - gram + 1)
        # A run ends where the value changes or its leftmost place has been the window's first, so equal windows of a text with a short period are in different runs.
        first = np.concatenate(([0], np.flatnonzero((low[1:] != low[:-1]) | (grams[: len(low) - 1] == low[:-1])) + 1, [len(low)]))
        start, n = first[:-1], np.diff(first)
        content = Strings(piece, _B2).hash(start, start + n + LENGTH - 1) + n.astype(np.uint64)
        parts.append((low[start], content, start + at, n))
    return tuple(np.concatenate(x) for x in zip(*parts, strict=True)) if parts else tuple(np.empty(0, t) for t in (np.uint64, np.uint64, np.int64, np.int64))


def proofs(raw: bytes, start: np.ndarray, windows: np.ndarray) -> list[int]:
    """A second hash of each run's bytes, of another kind."""
    import xxhash

    digest, view = xxhash.xxh3_64_intdigest, memoryview(raw)
    return [digest(view[a : a + n]) for a, n in zip(start.tolist(), (windows + (LENGTH - 1)).tolist(), strict=True)]


def window_classes(data: np.ndarray) -> np.ndarray:
    """Equal numbers for equal windows of ``LENGTH`` bytes, in suffix order, for every start; by tripling the compared length."""

    def ranked(key: np.ndarray) -> np.ndarray:
        order = np.argsort(key)
        new = np.empty(len(key), np.int64)
        new[0] = 0
        np.cumsum(key[order[1:]] != key[order[:-1]], out=new[1:])
        out = np.empty(len(key), np.int64)
        out[order] = new
        return out

    def joined(ranks: np.ndarray, second: int, third: int) -> np.ndarray:  # ranks stay below 2 ** 21, so three make one number
        n = len(ranks) - third
        return ranked((ranks[:n] << 42) | (ranks[second : second + n] << 21) | ranks[third:])

    wide = np.lib.stride_tricks.sliding_window_view(data, 8)
    ranks, length = ranked(np.ascontiguousarray(wide).view(">u8").ravel().astype(np.uint64)), 8
    while 3 * length < LENGTH:
        ranks = joined(ranks, length, 2 * length)
        length *= 3
    return joined(ranks, length, LENGTH - length)  # the last two strings may overlap


def longest_previous_factors(data: bytes) -> list[int]:
    """For each position the length of the longest string that starts there and at an earlier position."""
    n = len(data)
    if n == 0:
        return []
    ranks, length, levels = np.frombuffer(data, np.uint8).astype(np.int64) + 1, 1, []
    levels.append((1, ranks))
    while length < n:
        tail = np.zeros(n, np.int64)
        tail[: n - length] = ranks[length:] + 1
        ranks = np.unique(ranks * (int(tail.max()) + 1) + tail, return_inverse=True)[1].ravel().astype(np.int64) + 1
        length *= 2
        levels.append((length, ranks))
    order = np.argsort(ranks, kind="stable")
    common = np.zeros(n, np.int64)  # with the one before in suffix order
    a, b = order[:-1].copy(), order[1:].copy()
    for k, r in reversed(levels):
        inside = (np.maximum(a, b) + k) <= n
        same = np.zeros(n - 1, bool)
        same[inside] = r[a[inside]] == r[b[inside]]
        common[1:][same] += k
        a[same] += k
        b[same] += k
    out, stack = [0] * n, []
    for position, shared in [*zip(order.tolist(), common.tolist(), strict=True), (-1, 0)]:
        while stack and stack[-1][0] > position:  # the next smaller position has come
            was, least = stack.pop()
            out[was] = max(least, shared)
            shared = min(least, shared)
        stack.append((position, shared))
    return out


def previous_factors(data: np.ndarray, starts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Of each of ``starts`` (ascending) the nearest smaller and the nearest larger one from which ``LENGTH`` equal bytes start, or -1.

    In suffix order, suffixes with so long a common prefix are neighbours. Put in order of position among themselves,
    the previous smaller position of a suffix stands right before it and the next larger one right after it.
    """
    classes = window_classes(data)[starts]
    order = np.argsort(classes, kind="stable")
    same = classes[order[1:]] == classes[order[:-1]]
    before, after = np.full(len(starts), -1, np.int64), np.full(len(starts), -1, np.int64)
    before[order[1:][same]] = starts[order[:-1][same]]
    after[order[:-1][same]] = starts[order[1:][same]]
    return before, after


_RUN = "doc long, tag int, value long, content long, proof long, start int, windows int, n long"


def content_runs(docs: DataFrame) -> DataFrame:
    def of(docs_: np.ndarray, tags: np.ndarray, raws: list[bytes]) -> pd.DataFrame:
        found = [runs_of(np.frombuffer(r, np.uint8)) for r in raws]
        times = [len(x[0]) for x in found]
        proof = np.concatenate([np.array(proofs(r, f[2], f[3]), np.uint64) for r, f in zip(raws, found, strict=True)])
        mini, content, start, n = (np.concatenate(x) for x in zip(*found, strict=True))
        return pd.DataFrame({"doc": np.repeat(docs_, times), "tag": np.repeat(tags, times), "value": mini.view(np.int64), "content": content.view(np.int64), "proof": proof.view(np.int64), "start": start.astype(np.int32), "windows": n.astype(np.int32), "n": np.ones(len(start), np.int64)})

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for part in lean(batches, 256):  # runs take several times the memory of their texts
            if len(part):
                yield of(part["doc"].to_numpy(), part["tag"].to_numpy(), [(t or "").encode("utf-8", "replace") for t in part["text"]])

    return docs.select("doc", "tag", "text").mapInPandas(run, _RUN)


def split_runs(pieces: DataFrame, gram: int) -> DataFrame:
    """Runs by strings of ``gram`` bytes inside of ``pieces``, with their bytes and how often the piece occurs."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in lean(batches):
            out = []
            for doc, tag, begin, n, raw in zip(*(batch[c] for c in ("doc", "tag", "start", "n", "raw")), strict=True):
                value, content, start, windows = runs_of(np.frombuffer(raw, np.uint8), gram)
                proof = np.array(proofs(raw, start, windows), np.uint64).view(np.int64)
                out += [(doc, tag, v, c, p, begin + a, w, n, raw[a : a + w + LENGTH - 1]) for v, c, p, a, w in zip(value.view(np.int64).tolist(), content.view(np.int64).tolist(), proof.tolist(), start.tolist(), windows.tolist(), strict=True)]
            yield pd.DataFrame(out, columns=["doc", "tag", "value", "content", "proof", "start", "windows", "n", "raw"])

    return pieces.select("doc", "tag", "start", "n", "raw").mapInPandas(run, _RUN + ", raw binary")


def in_suffix_order(runs: DataFrame) -> DataFrame:
    """``doc, tag, n, start, repeated, later``: windows (marked by bytes of 0 and 1) of distinct runs under one value that occur elsewhere, and earlier."""

    def solve(rows: pd.DataFrame) -> pd.DataFrame:
        if not len(rows):
            return pd.DataFrame({"doc": [], "tag": [], "n": [], "start": [], "repeated": [], "later": []})
        rows = rows.sort_values(["doc", "tag", "start"], kind="stable")
        raws = rows["raw"].tolist()
        data = np.frombuffer(b"".join(raws), np.uint8)
        own = np.zeros(len(data), bool)
        ends = np.cumsum([len(r) for r in raws])
        begins = ends - [len(r) for r in raws]
        for a, b in zip(begins, ends, strict=True):
            own[a : b - LENGTH + 1] = True
        at = np.flatnonzero(own)
        before, after = previous_factors(data, at)
        later, again = np.zeros(len(data), np.uint8), np.zeros(len(data), np.uint8)
        later[at] = before >= 0
        again[at] = (before >= 0) | (after >= 0)
        cut = [slice(a, b - LENGTH + 1) for a, b in zip(begins, ends, strict=True)]
        return pd.DataFrame({"doc": rows["doc"].to_numpy(), "tag": rows["tag"].to_numpy(), "n": rows["n"].to_numpy(), "start": rows["start"].to_numpy(), "repeated": [again[c].tobytes() for c in cut], "later": [later[c].tobytes() for c in cut]})

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        rest, most = None, 1_000_000
        for batch in lean(batches):
            rest = batch if rest is None else pd.concat([rest, batch], ignore_index=True)
            while len(rest):
                sizes = rest["raw"].str.len().cumsum().to_numpy()
                last = rest["value"].to_numpy() == rest["value"].iloc[-1]
                whole = int((~last).sum())
                if whole == 0 or sizes[-1] < most // 4:
                    break
                take = int(np.searchsorted(sizes, most)) if sizes[whole - 1] > most else whole
                values = rest["value"].to_numpy()
                while 0 < take < whole and values[take] == values[take - 1]:
                    take += 1
                take = min(max(take, 1), whole)
                while take < whole and values[take] == values[take - 1]:
                    take += 1
                yield solve(rest.iloc[:take])
                rest = rest.iloc[take:].reset_index(drop=True)
        if rest is not None and len(rest):
            yield solve(rest)

    return runs.repartition("value").sortWithinPartitions("value").select("value", "doc", "tag", "n", "start", "raw").mapInPandas(run, "doc long, tag int, n long, start int, repeated binary, later binary")


def keyed(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``row, doc, tag, text``: only repeated rows share ``doc, tag``. Without an id, ``doc`` is a negative hash of the text."""
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    none = F.xxhash64(F.lit(2), text).bitwiseOR(F.lit(-(1 << 63)))
    return docs.select(F.struct(*docs.columns).alias("row"), F.coalesce(F.col(id_col).cast("long"), none).alias("doc"), F.hash(F.lit(1), text).alias("tag"), text.alias("text"))


def marked_spans(pieces: DataFrame, marks: str) -> DataFrame:
    def spans(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in lean(batches):
            out = []
            for row in batch.itertuples(index=False):
                flags = np.frombuffer(b"\0" + row.marks + b"\0", np.uint8).astype(np.int8)
                edge = np.diff(flags)
                out += [(row.doc, row.tag, row.start + a, b - a) for a, b in zip(np.flatnonzero(edge == 1).tolist(), np.flatnonzero(edge == -1).tolist(), strict=True)]
            yield pd.DataFrame(out, columns=["doc", "tag", "start", "windows"])

    return in_suffix_order(pieces).select("doc", "tag", "start", F.col(marks).alias("marks")).mapInPandas(spans, "doc long, tag int, start int, windows int")


def whole_runs(runs: DataFrame, distinct: DataFrame, keep_first: bool) -> DataFrame:
    """Spans of the runs that are equal to another, as a whole; of equal ones the first may stay."""
    again = distinct.where("n > 1").select(F.col("value").alias("v"), F.col("content").alias("c"), F.col("proof").alias("p"), "first.doc", "first.tag", "first.start").withColumnsRenamed({"doc": "d", "tag": "t", "start": "s"})
    whole = runs.join(again, (F.col("value") == F.col("v")) & (F.col("content") == F.col("c")) & (F.col("proof") == F.col("p")))
    if keep_first:
        whole = whole.where(~((F.col("doc") == F.col("d")) & (F.col("tag") == F.col("t")) & (F.col("start") == F.col("s"))))
    return whole.select("doc", "tag", "start", "windows").distinct()


def with_bytes(asked: DataFrame, docs: DataFrame) -> DataFrame:
    texts = maybe_in(docs.select("doc", "tag", "text"), "doc", asked.select("doc")).withColumnsRenamed({"doc": "d", "tag": "t"})
    fetched = asked.join(texts, (F.col("doc") == F.col("d")) & (F.col("tag") == F.col("t")))
    raw = F.substring(F.encode("text", "UTF-8"), F.col("start") + 1, F.col("windows") + (LENGTH - 1))
    # Repeated rows give a run more than once; one is enough.
    return fetched.select("value", "n", "kinds", "doc", "tag", "start", raw.alias("raw")).dropDuplicates(["value", "doc", "tag", "start"])


def repeats(docs: DataFrame, keep_first: bool = False) -> DataFrame:
    """``doc, tag, starts, stops``: byte spans to remove of every document (of ``keyed``) that has any, merged and in order."""
    with Scratch() as tmp:
        runs = content_runs(docs)
        # A table of its own, so that a value with very many runs can be split in the join.
        often = tmp.durable(runs.groupBy("value").agg(F.count(F.lit(1)).alias("c")).where("c > 1").select(F.col("value").alias("v")), "suffix-often")
        runs = tmp.durable(runs.join(often, F.col("value") == F.col("v")).drop("v"), "suffix-runs")
        spans = []
        for level, gram in enumerate(GRAMS):
            if level:
                runs = tmp.durable(split_runs(pieces.where(F.col("kinds") > ORDERED), gram), "suffix-runs")  # noqa: F821  of the level before
            place = ["doc", "tag", "start", "windows", *(["raw"] if level else [])]
            distinct = tmp.durable(runs.groupBy("value", "content", "proof").agg(F.sum("n").alias("n"), F.min(F.struct(*place)).alias("first")), "suffix-distinct")
            kinds = distinct.groupBy("value").agg(F.count(F.lit(1)).alias("kinds"), F.min("n").alias("least")).where("kinds > 1")
            if not keep_first:
                kinds = kinds.where("least = 1")  # else all its runs are repeats as a whole
            kinds = tmp.durable(kinds.select(F.col("value").alias("v"), "kinds"), "suffix-kinds")
            asked = tmp.durable(distinct.join(kinds, F.col("value") == F.col("v")).select("value", "n", "kinds", "first.*"), "suffix-asked")
            pieces = asked if level else tmp.durable(with_bytes(asked, docs), "suffix-bytes")
            # In the last size all windows of a value are equal but for their hashes' collisions.
            few = pieces if gram == LENGTH else pieces.where(F.col("kinds") <= ORDERED)
            spans += [tmp.durable(whole_runs(runs, distinct, keep_first), "suffix-whole"), tmp.durable(marked_spans(few, "later" if keep_first else "repeated"), "suffix-marked")]
            tmp.drop(runs, distinct, kinds)
            if gram == LENGTH or pieces.where(F.col("kinds") > ORDERED).isEmpty():
                break
        all_spans = spans[0]
        for more in spans[1:]:
            all_spans = all_spans.unionByName(more)
        lists = all_spans.groupBy("doc", "tag").agg(F.array_sort(F.collect_list(F.struct("start", (F.col("start") + F.col("windows") + (LENGTH - 1)).alias("stop")))).alias("s"))
        merged = """aggregate(s, cast(array() as array<struct<start:int,stop:int>>), (a, x) ->
            if(size(a) > 0 and element_at(a, -1).stop >= x.start,
               concat(slice(a, 1, size(a) - 1), array(named_struct('start', element_at(a, -1).start, 'stop', greatest(element_at(a, -1).stop, x.stop)))),
               concat(a, array(x))))"""
        lists = lists.select("doc", "tag", F.expr(merged).alias("s")).select("doc", "tag", "s.start", "s.stop").withColumnsRenamed({"start": "starts", "stop": "stops"})
        return durable(lists, "suffix-spans")


def with_repeats(docs: DataFrame, keep_first: bool = False) -> DataFrame:
    """Rows of ``keyed`` with their spans (null: none). Texts that surely have none are not shuffled."""
    found = repeats(docs, keep_first)
    none = docs.select("*", F.expr("cast(null as array<int>)").alias("starts"), F.expr("cast(null as array<int>)").alias("stops"))
    some = maybe_in(docs, "doc", found.select("doc")).join(found, ["doc", "tag"], "left").select(*none.columns)
    return maybe_in(none, "doc", found.select("doc"), invert=True).unionByName(some)


def later_copies(rows: DataFrame) -> DataFrame:
    """``rows`` of ``with_repeats``, where of repeated rows of at least ``LENGTH`` bytes all but one are one span from end to end.

    Only rows that may be repeated are written and numbered; the number tells the copies apart.
    """
    size = F.octet_length("text")
    times = durable(rows.where(size >= LENGTH).groupBy("doc", "tag").agg(F.count(F.lit(1)).alias("times")).where("times > 1"), "suffix-repeated")
    some = durable(maybe_in(rows, "doc", times.select("doc")).withColumn("copy", F.monotonically_increasing_id()), "suffix-copies")
    first = some.groupBy("doc", "tag").agg(F.min("copy").alias("copy")).withColumn("first", F.lit(True))
    marked = some.join(first, ["doc", "tag", "copy"], "left").withColumn("later", F.col("first").isNull() & (size >= LENGTH))
    marked = marked.withColumns({"starts": F.when(F.col("later"), F.array(F.lit(0))).otherwise(F.col("starts")), "stops": F.when(F.col("later"), F.array(size)).otherwise(F.col("stops"))})
    return maybe_in(rows, "doc", times.select("doc"), invert=True).unionByName(marked.select(*rows.columns))


def without_spans(raw: bytes, starts, stops) -> bytes:
    if starts is None:
        return raw
    parts, at = [], 0
    for a, b in zip(starts, stops, strict=True):
        parts.append(raw[at:a])
        at = b
    return b"".join([*parts, raw[at:]])


def digest(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, n_bytes, n_removed, n_spans, kept_sha256`` of every row, if every copy of a repeated string goes.

    A null text counts as empty. Texts shorter than the window have no repeats. Repeated rows are repeats of each other.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in lean(batches):  # ids stay in Arrow: pandas makes a column with a null a float one
            out = []
            for text, starts, stops in zip(batch.column("text"), batch.column("starts"), batch.column("stops"), strict=True):
                raw, starts = text.as_py().encode("utf-8", "replace"), starts.as_py()
                kept = without_spans(raw, starts, stops.as_py())
                out.append((len(raw), len(raw) - len(kept), len(starts or ()), hashlib.sha256(kept).hexdigest()))
            counts = [pa.array([x[k] for x in out], pa.int64()) for k in range(3)]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *counts, pa.array([x[3] for x in out], pa.string())], names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"])

    rows = with_repeats(keyed(docs, id_col, text_col))
    return rows.select(F.col(f"row.{id_col}").cast("long").alias("doc_id"), "text", "starts", "stops").mapInArrow(run, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string")


def cut_repeats(docs: DataFrame, least: int = 1) -> DataFrame:
    """``docs`` without later copies of repeated strings; first ones stay. A character of which a span holds a part goes with it.

    Columns stay as they were, but ``n_chars``, where there is one, follows the text. Rows left with fewer than
    ``least`` characters go, unless they were so before.
    """

    def cut(texts: Column, starts: Column, stops: Column) -> Column:
        @F.pandas_udf("string")
        def run(batches: Iterator[tuple[pd.Series, pd.Series, pd.Series]]) -> Iterator[pd.Series]:
            for t, a, b in batches:
                yield pd.Series([without_spans(x.encode("utf-8", "replace"), y, z).decode("utf-8", "ignore") for x, y, z in zip(t, a, b, strict=True)], dtype=object)

        return run(texts, starts, stops)

    rows = later_copies(with_repeats(keyed(docs), keep_first=True))
    same = rows.where("starts is null").select("row.*")
    new = rows.where("starts is not null").withColumn("new", cut(F.col("text"), F.col("starts"), F.col("stops"))).where(F.length("new") >= least)
    new = new.select("row.*", "new").withColumn("text", F.col("new")).drop("new")
    if "n_chars" in docs.columns:
        new = new.withColumn("n_chars", F.length("text").cast(dict(docs.dtypes)["n_chars"]))
    return same.unionByName(new.select(*docs.columns))


def op7_repeated_spans(spark, sf_dir):
    return digest(documents(spark, sf_dir))


#: Every window by itself, counted by its md5; texts are cut into pieces of 1,000 windows, as substrings far into a long text are slow.
ORACLE_OP7 = """
WITH d AS MATERIALIZED (SELECT row_number() OVER () AS rid, doc_id, hex(encode(coalesce(text, ''))) AS x, CAST(octet_length(encode(coalesce(text, ''))) AS BIGINT) AS n FROM documents),
p AS MATERIALIZED (SELECT rid, n, c, substr(x, 2000 * c + 1, 2398) AS y FROM (SELECT rid, n, x, unnest(range((n + 800) // 1000)) AS c FROM d WHERE n >= 200)),
w AS MATERIALIZED (SELECT rid, 1000 * c + i AS pos, md5(substr(y, 2 * i + 1, 400)) AS m FROM (SELECT rid, c, y, unnest(range(least(1000, n - 199 - 1000 * c))) AS i FROM p)),
g AS (SELECT rid, pos FROM w WHERE m IN (SELECT m FROM w GROUP BY m HAVING count(*) > 1)),
i AS (SELECT rid, pos, sum(fresh) OVER (PARTITION BY rid ORDER BY pos) AS island FROM (SELECT rid, pos, CASE WHEN pos <= lag(pos) OVER (PARTITION BY rid ORDER BY pos) + 200 THEN 0 ELSE 1 END AS fresh FROM g)),
s AS MATERIALIZED (SELECT rid, min(pos) AS a, max(pos) + 200 AS b FROM i GROUP BY rid, island),
k AS (SELECT rid, a, coalesce(lag(b) OVER (PARTITION BY rid ORDER BY a), 0) AS since FROM s),
j AS (SELECT k.rid, string_agg(substr(x, 2 * since + 1, 2 * (a - since)), '' ORDER BY a) AS lead FROM k JOIN d USING (rid) GROUP BY k.rid),
t AS (SELECT rid, sum(b - a) AS removed, count(*) AS spans, max(b) AS last FROM s GROUP BY rid)
SELECT doc_id, n AS n_bytes, CAST(coalesce(removed, 0) AS BIGINT) AS n_removed, CAST(coalesce(spans, 0) AS BIGINT) AS n_spans, sha256(unhex(coalesce(lead, '') || substr(x, 2 * coalesce(last, 0) + 1))) AS kept_sha256
FROM d LEFT JOIN t USING (rid) LEFT JOIN j USING (rid)
"""
