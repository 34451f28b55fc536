"""Packing by cutting-stock column generation.

Documents become tokens; each is cut into whole sequences and one rest. How many pieces have which length is all that
the plan needs: a linear program over patterns (which lengths share a sequence) is solved by column generation, where a
knapsack dynamic program prices the patterns. The rounded solution says how often each pattern is used; the few pieces
that rounding leaves over are packed best fit first. Every piece is then ranked among those of its length, and the rank
alone determines its pattern, sequence and offset, so pieces are placed by one join with a table of rank intervals.

The histogram has at most ``capacity`` rows and the plan's size depends on the capacity, not on the corpus.
"""

from __future__ import annotations

import json
import os
import re
import zlib
from collections.abc import Iterator
from functools import cached_property

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from twotier.llm.common import HASH_BITS, documents, durable, lean, stable_hash

#: Length of a run of white space that the faster library surely takes.
SPACES = 100_000
PIECES = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long"


class Encoder:
    """Token ids, as little-endian 32-bit numbers, of texts.

    The tokenizer file is read for its vocabulary. One of plain byte-level merges, in which the ids of merged tokens
    follow the order of the merges, is run by the faster of the two libraries that implement it; the ids are the same.
    Any other file is run by the library that it was written for, and so is a text that the faster one may treat
    otherwise: one with a run of white space over ``SPACES``, and, with ``added_tokens``, one that holds the string of
    an added token. Without ``added_tokens`` the strings of special tokens are ordinary text.
    """

    _kept: dict[tuple[str, bool], Encoder] = {}

    def __init__(self, path: str, added_tokens: bool = False):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        self.path, self.added_tokens = path, added_tokens
        self.added = [t["content"] for t in spec.get("added_tokens", [])] if added_tokens else []
        self.fast = self._merges(spec)

    @cached_property
    def model(self):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        model = Tokenizer.from_file(self.path)
        if not self.added_tokens:
            model.encode_special_tokens = True
        return model

    @classmethod
    def of(cls, path: str, added_tokens: bool = False) -> Encoder:
        """One encoder a process, as Python workers are used for many tasks."""
        if (path, added_tokens) not in cls._kept:
            cls._kept[path, added_tokens] = cls(path, added_tokens)
        return cls._kept[path, added_tokens]

    @staticmethod
    def _merges(spec: dict):
        model, before = spec.get("model") or {}, spec.get("pre_tokenizer") or {}
        if model.get("type", "BPE") != "BPE" or spec.get("normalizer") or before.get("type") != "ByteLevel" or before.get("add_prefix_space") or before.get("use_regex") is False:
            return None
        import tiktoken

        plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
        others = [b for b in range(256) if b not in set(plain)]
        byte_of = {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(others)}
        special = {t["content"] for t in spec.get("added_tokens", [])}
        ranks = {bytes(byte_of[c] for c in token): i for token, i in model["vocab"].items() if token not in special}
        merges = [m if isinstance(m, str) else " ".join(m) for m in model["merges"]]
        ids = [model["vocab"][m.replace(" ", "")] for m in merges]
        if ids != sorted(ids) or len(ranks) != 256 + len(ids):
            return None
        pattern = r"'(?:[sdmt]|ll|ve|re)| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
        return tiktoken.Encoding("byte-level", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})

    def encode(self, text: str) -> bytes:
        if self.fast and not any(t in text for t in self.added) and not (len(text) > SPACES and any(len(m[0]) > SPACES for m in re.finditer(r"\s+", text))):
            return np.asarray(self.fast.encode_to_numpy(text, allowed_special=set(), disallowed_special=()), "<u4").tobytes()
        return np.asarray(self.model.encode(text, add_special_tokens=False).ids, "<u4").tobytes()


def pieces(docs: DataFrame, tokenizer: str, capacity: int = 1024, end_id: int = 0, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = False, added_tokens: bool = False) -> DataFrame:
    """Pieces of every document: its ids and ``end_id``, cut every ``capacity`` ids; a null text counts as empty. ``with_ids`` adds the ids themselves."""
    end = np.asarray([end_id], "<u4").tobytes()

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = Encoder.of(tokenizer, added_tokens)
        kinds = [pa.int64(), pa.int64(), pa.int64(), pa.int64(), *([pa.binary()] if with_ids else [])]
        for batch in lean(batches):  # ids of documents stay in Arrow: pandas makes a column with a null a float one
            rows: list[int] = []
            out: list[list] = [[] for _ in kinds]
            for row, text in enumerate(batch.column("text")):
                ids = encoder.encode(text.as_py() or "") + end
                n = len(ids) // 4
                for start in range(0, n, capacity):
                    part = ids[4 * start : 4 * (start + capacity)]
                    rows.append(row)
                    for column, value in zip(out, (start, len(part) // 4, zlib.crc32(part), n, part), strict=False):
                        column.append(value)
            columns = [batch.column("doc_id").take(pa.array(rows, pa.int64())), *(pa.array(c, t) for c, t in zip(out, kinds, strict=True))]
            yield pa.RecordBatch.from_arrays(columns, names=["doc_id", "start", "length", "ids_crc32", "doc_tokens", *(["ids"] if with_ids else [])])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(cut, PIECES + ", ids binary" * with_ids)


def price(values: np.ndarray, lengths: np.ndarray, capacity: int) -> tuple[float, np.ndarray]:
    """The pattern of the largest value, by dynamic programming over the used length."""
    best, pick = np.zeros(capacity + 1), np.full(capacity + 1, -1)
    order = np.argsort(lengths)
    ls, vs = lengths[order], values[order]
    upto = np.searchsorted(ls, np.arange(capacity + 1), side="right")
    for c in range(int(ls[0]), capacity + 1):
        got = best[c - ls[: upto[c]]] + vs[: upto[c]]
        k = int(got.argmax())
        if got[k] > best[c - 1] + 1e-12:
            best[c], pick[c] = got[k], order[k]
        else:
            best[c] = best[c - 1]
    pattern, c = np.zeros(len(lengths), int), capacity
    while c > 0:
        if pick[c] < 0:
            c -= 1
        else:
            pattern[pick[c]] += 1
            c -= int(lengths[pick[c]])
    return float(best[capacity]), pattern


def solve(lengths: np.ndarray, counts: np.ndarray, capacity: int, gap: float = 5e-4, rounds: int = 3000) -> tuple[np.ndarray, np.ndarray]:
    """Patterns (rows) and how often each is used, in the linear relaxation; stops once proven within ``gap`` of its optimum."""
    m = len(lengths)
    patterns = np.diag(capacity // lengths)
    inverse = np.diag(1.0 / (capacity // lengths))
    use = (inverse * counts).sum(axis=1)  # plain sums: the threads of a BLAS have stalled beside the JVM
    for k in range(rounds):
        duals = inverse.sum(axis=0)
        value, pattern = price(duals, lengths, capacity)
        if value <= 1 + gap:  # use.sum() / value bounds the optimum from below
            break
        step = (inverse * pattern).sum(axis=1)
        ratio = np.where(step > 1e-9, use / np.where(step > 1e-9, step, 1), np.inf)
        out = int(ratio.argmin())
        use = np.maximum(use - ratio[out] * step, 0)
        use[out] = ratio[out]
        patterns[out] = pattern
        row = inverse[out] / step[out]
        inverse -= step[:, None] * row
        inverse[out] = row
        if k % 200 == 199:
            inverse = 2 * inverse - np.einsum("ij,jk->ik", np.einsum("ij,jk->ik", inverse, patterns.T.astype(float)), inverse)  # a Newton step against drift
            use = np.maximum((inverse * counts).sum(axis=1), 0)
    return patterns, use


def plan(histogram: dict[int, int], capacity: int) -> list[tuple[int, int, int, int, int, int]]:
    """Rank intervals ``(size, first rank, end rank, copies in a sequence, first sequence, first slot)`` that cover every piece once."""
    left = {n: c for n, c in histogram.items() if c}
    next_rank = dict.fromkeys(left, 0)
    out, sequence = [], 0

    def place(pattern: dict[int, int], times: int) -> None:
        nonlocal sequence
        slot = 0
        for n in sorted(pattern, reverse=True):
            a = pattern[n]
            out.append((n, next_rank[n], next_rank[n] + a * times, a, sequence, slot))
            next_rank[n] += a * times
            left[n] -= a * times
            slot += a
        sequence += times

    if left:
        sizes = np.array(sorted(left))
        patterns, use = solve(sizes, np.array([left[n] for n in sizes], float), capacity)
        for k in np.argsort(-use):
            pattern = {int(sizes[j]): int(a) for j, a in enumerate(patterns[k]) if a}
            times = min(int(use[k] + 1e-6), *(left[n] // a for n, a in pattern.items())) if pattern else 0
            if times > 0:
                place(pattern, times)
    while any(left.values()):  # best fit, longest first; a few for each pattern
        room, pattern = capacity, {}
        while fits := [n for n, c in left.items() if n <= room and c > pattern.get(n, 0)]:
            n = max(fits)
            pattern[n] = pattern.get(n, 0) + 1
            room -= n
        place(pattern, min(left[n] // a for n, a in pattern.items()))
    return out


def ranked(rows: DataFrame, bucket_bits: int = 10) -> DataFrame:
    """``rows`` with ``rank`` among those of the same ``size``, from 0: by bucket of a stable hash, then inside the bucket."""
    keyed = rows.withColumn("h", stable_hash(F.col("doc_id"), F.col("start"), F.col("ids_crc32"))).withColumn("bucket", F.shiftrightunsigned("h", HASH_BITS - bucket_bits).cast("int"))
    per = keyed.groupBy("size", "bucket").agg(F.count(F.lit(1)).alias("n"))  # sizes * 2 ** bucket_bits rows at most
    before = Window.partitionBy("size").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    offsets = per.select(F.col("size").alias("l"), F.col("bucket").alias("b"), F.coalesce(F.sum("n").over(before), F.lit(0)).alias("base"))
    inside = Window.partitionBy("size", "bucket").orderBy("h", "doc_id", "start", "ids_crc32")
    numbered = keyed.withColumn("number", F.row_number().over(inside) - 1)
    joined = numbered.join(offsets, (F.col("size") == F.col("l")) & (F.col("bucket") == F.col("b")))
    return joined.withColumn("rank", F.col("base") + F.col("number")).drop("h", "bucket", "l", "b", "base", "number")


def pack(rows: DataFrame, capacity: int = 1024, grain: int = 8) -> DataFrame:
    """``rows`` (pieces; read more than once, so better durable) with ``sequence_id`` and ``offset``.

    The plan counts lengths in units of ``grain`` ids, rounded up, which keeps the linear program small and costs half a
    grain of padding a piece. Every piece lies in one sequence; pieces of a sequence follow each other without gaps from
    offset 0. Equal pieces are interchangeable. An empty table gives an empty result.
    """
    sized = rows.withColumn("size", F.expr(f"(length + {grain - 1}) div {grain}"))
    histogram = {r["size"]: r["count"] for r in sized.groupBy("size").count().collect()}  # capacity / grain rows at most
    table = rows.sparkSession.createDataFrame(plan(histogram, capacity // grain), "l long, lo long, hi long, a long, seq long, slot long")
    placed = ranked(sized).join(F.broadcast(table), (F.col("size") == F.col("l")) & (F.col("rank") >= F.col("lo")) & (F.col("rank") < F.col("hi")))
    placed = placed.withColumn("sequence_id", F.expr("seq + (rank - lo) div a")).withColumn("slot", F.expr("slot + (rank - lo) % a"))
    before = Window.partitionBy("sequence_id").orderBy("slot").rowsBetween(Window.unboundedPreceding, -1)  # at most capacity rows
    placed = placed.withColumn("offset", F.coalesce(F.sum("length").over(before), F.lit(0)))
    return placed.drop("size", "rank", "l", "lo", "hi", "a", "seq", "slot")


def sequences(placed: DataFrame) -> DataFrame:
    """The sequences themselves, from pieces placed with their ids: ``sequence_id, fill, pieces`` in the order of their offsets (at most a sequence's length of them)."""
    return placed.groupBy("sequence_id").agg(F.sum("length").alias("fill"), F.array_sort(F.collect_list(F.struct("offset", "doc_id", "start", "ids"))).alias("pieces"))


def default_tokenizer() -> str:
    from twotier import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def pack_documents(docs: DataFrame, tokenizer: str | None = None, capacity: int = 1024, added_tokens: bool = False) -> DataFrame:
    """Pieces of all documents with their places: columns of ``PIECES``, ``sequence_id`` and ``offset``.

    With ``added_tokens``, as op6 and the pipeline have it, the strings of added tokens get their own ids, which is the
    tokenizer's default; else they are ordinary text.
    """
    return pack(durable(pieces(docs, tokenizer or default_tokenizer(), capacity, added_tokens=added_tokens), "pack-pieces"), capacity)


def op6_pack_sequences(spark, sf_dir):
    return pack_documents(documents(spark, sf_dir), added_tokens=True)
