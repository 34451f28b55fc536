"""Factors that reach the window, popular values that are split, and the SQL of three operators on the small tables."""

import hashlib
import random

import numpy as np
import pytest

from tests.conftest import SF
from twotier.llm import near_dups, registry, sharding, suffix_dedup


def test_previous_factors_are_those_of_the_array():
    rng = random.Random(5)
    for _ in range(5):
        parts = [bytes(rng.choice(b"ab") for _ in range(rng.randrange(60, 300))) for _ in range(3)]
        data = b"".join(rng.choice(parts) for _ in range(8))
        n = len(data) - suffix_dedup.LENGTH + 1
        lengths = suffix_dedup.longest_previous_factors(data)
        before, after = suffix_dedup.previous_factors(np.frombuffer(data, np.uint8), np.arange(n))
        assert [b >= 0 for b in before] == [x >= suffix_dedup.LENGTH for x in lengths[:n]]
        for i, j in enumerate(after.tolist()):
            later = data.find(data[i : i + suffix_dedup.LENGTH], i + 1)
            assert j == later
    assert any(b >= 0 for b in before)


def test_popular_values_are_split(spark, monkeypatch):
    """One line of 120 bytes in many surroundings, which a few texts share further."""
    monkeypatch.setattr(suffix_dedup, "ORDERED", 3)
    line = hashlib.sha512(b"line").hexdigest()[:120]
    own = [hashlib.sha512(str(i).encode()).hexdigest() for i in range(40)]
    rows = [(i, own[i % 30] + line + own[(i * 7) % 40]) for i in range(120)]
    found = {r["doc_id"]: r["n_removed"] for r in suffix_dedup.digest(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    seen = {}
    for _, t in rows:
        for i in range(len(t) - 199):
            seen[t[i : i + 200]] = seen.get(t[i : i + 200], 0) + 1
    for doc, t in rows:
        gone = bytearray(len(t))
        for i in range(len(t) - 199):
            if seen[t[i : i + 200]] > 1:
                gone[i : i + 200] = b"\1" * 200
        assert found[doc] == sum(gone)
    kept = suffix_dedup.cut_repeats(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    first = {}
    for doc, t in rows:
        for i in range(len(t) - 199):
            first.setdefault(t[i : i + 200], doc)
    for r in kept:
        t = rows[r["doc_id"]][1]
        gone = bytearray(len(t))
        for i in range(len(t) - 199):
            if first[t[i : i + 200]] != r["doc_id"]:
                gone[i : i + 200] = b"\1" * 200
        assert r["text"] == "".join(c for c, g in zip(t, gone, strict=True) if not g)


@pytest.mark.parametrize("name", ["op1_shard_prefix_sums", "op7_repeated_spans", "op9_hamming_join"])
def test_sql_agrees(spark, name):
    import duckdb

    db = duckdb.connect()
    db.execute(f"CREATE VIEW documents AS SELECT * FROM '{SF}/documents.parquet'")
    cursor = db.execute(registry.oracle_sql()[name])
    columns = [c[0] for c in cursor.description]
    want = sorted(map(str, cursor.fetchall()))
    module = {"op1": sharding.op1_shard_prefix_sums, "op7": suffix_dedup.op7_repeated_spans, "op9": near_dups.op9_hamming_join}[name.split("_")[0]]
    assert sorted(str(tuple(r[c] for c in columns)) for r in module(spark, SF).collect()) == want
