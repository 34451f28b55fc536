"""Every stage of the pipeline against a plain version in memory, each judged on what the stage before it kept."""

import re
import zlib
from collections import Counter, defaultdict

import pytest

import corpus_pipeline
from tests.conftest import SF
from twotier.llm import mixing, packing, quality

LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


@pytest.fixture(scope="module")
def stages(spark):
    """Input and output rows of every stage."""
    docs, found = spark.read.parquet(f"{SF}/documents.parquet").coalesce(2), []
    for _, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, SF)
        rows = out.collect()
        found.append((docs.collect(), rows, out.columns))
        docs = spark.createDataFrame(rows, out.schema).coalesce(2)
    return found


def test_all_but_the_last_return_the_columns_of_documents(stages):
    assert all(columns == ["doc_id", "text", "lang", "source", "n_chars"] for _, _, columns in stages[:-1])


def test_quality_rules(spark, stages):
    before, after, _ = stages[0]
    labels = spark.read.parquet(f"{SF}/labels.parquet")
    cuts = {r["stratum"]: r["cuts"] for r in quality.calibrate(quality.measured(spark.createDataFrame(before)), labels).collect()}
    want = []
    for r in before:
        n, _, _, _, repeated, *bins = quality.measure(r["text"])
        if n >= 50 and 100 * repeated <= 50 * n and not any(b >= c for b, c in zip(bins, cuts.get(r["lang"] or "", [99] * len(bins)), strict=True)):
            want.append(r)
    assert Counter(after) == Counter(want) and 0 < len(after) < len(before)


def shingles(text):
    words = re.findall(r"[^\x20\x09-\x0D]+", (text or "").translate(LOWER))
    return frozenset(zip(*(words[i:] for i in range(5)), strict=False)) if len(words) >= 5 else frozenset([tuple(words)] if words else [])


def test_near_duplicates(stages):
    before, after, _ = stages[1]
    sets = [shingles(r["text"]) for r in before]
    parent = list(range(len(before)))

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i, a in enumerate(sets):
        for j in range(i):
            if a and 100 * len(a & sets[j]) >= 75 * len(a | sets[j]):
                parent[find(i)] = find(j)
    least = defaultdict(list)
    for i, r in enumerate(before):
        least[find(i) if sets[i] else (i,)].append(r["doc_id"])
    assert sorted(r["doc_id"] for r in after) == sorted(min(x) for x in least.values())


def test_repeated_passages(stages):
    before, after, _ = stages[2]
    first = {}
    raws = sorted((r["doc_id"], r["text"].encode()) for r in before)
    for doc, raw in raws:
        for i in range(len(raw) - 199):
            first.setdefault(raw[i : i + 200], (doc, i))
    want = {}
    for doc, raw in raws:
        gone = bytearray(len(raw))
        for i in range(len(raw) - 199):
            if first[raw[i : i + 200]] != (doc, i):
                gone[i : i + 200] = b"\1" * 200
        kept = bytes(b for b, g in zip(raw, gone, strict=True) if not g).decode("utf-8", "ignore")
        if kept or not raw:
            want[doc] = kept
    assert {r["doc_id"]: r["text"] for r in after} == want
    assert all(r["n_chars"] == len(r["text"]) for r in after if r["text"] != next(b["text"] for b in before if b["doc_id"] == r["doc_id"]))


def test_mixed_sources(spark, stages, tmp_path):
    import duckdb

    before, after, _ = stages[3]
    spark.createDataFrame(before).write.parquet(str(tmp_path / "d"))
    db = duckdb.connect()
    db.execute(f"CREATE VIEW documents AS SELECT * FROM '{tmp_path}/d/*.parquet'")
    copies = {d: c for d, c in db.execute(f"SELECT doc_id, copies FROM ({mixing.ORACLE_OP10})").fetchall() if c}
    assert Counter(r["doc_id"] for r in after) == Counter(copies)


def test_packed_sequences(stages):
    from tokenizers import Tokenizer

    before, after, _ = stages[4]
    model = Tokenizer.from_file(packing.default_tokenizer())
    ids = {r["doc_id"]: model.encode(r["text"] or "", add_special_tokens=False).ids + [0] for r in before}
    assert Counter(r["doc_id"] for r in after if r["start"] == 0) == Counter(r["doc_id"] for r in before)
    fill = defaultdict(list)
    for r in after:
        part = ids[r["doc_id"]][r["start"] : r["start"] + r["length"]]
        assert len(part) == r["length"] and zlib.crc32(b"".join(i.to_bytes(4, "little") for i in part)) == r["ids_crc32"]
        fill[r["sequence_id"]].append((r["offset"], r["length"]))
    assert sum(r["length"] for r in after) == sum(len(ids[r["doc_id"]]) for r in before)
    for parts in fill.values():
        parts.sort()
        assert [o for o, _ in parts] == [sum(n for _, n in parts[:k]) for k in range(len(parts))] and sum(n for _, n in parts) <= 1024
