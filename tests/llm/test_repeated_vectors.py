"""Answers against the SQL where rows are repeated and k is larger than the first reads."""

from collections import Counter

import duckdb
import pytest
from pyspark.sql import functions as F

from twotier.llm import vector_scan


@pytest.mark.parametrize("k", [10, 20])
def test_repeated_rows(spark, k):
    rows = [(i, [((i * 37 + d * 11) % 101) / 101 - 0.3 for d in range(6)]) for i in range(1, 90)]
    rows += [(100, rows[3][1]), (100, rows[3][1]), (200, rows[5][1]), (200, rows[40][1]), (200, rows[5][1]), (7, rows[6][1]), (7, rows[50][1]), (300, rows[8][1])]
    table = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    found = Counter(map(tuple, vector_scan.top_k(table, F.col("vec_id") % 100 == 0, k).collect()))
    base = duckdb.connect()
    base.execute("CREATE TABLE embeddings (vec_id BIGINT, embedding FLOAT[])")
    base.executemany("INSERT INTO embeddings VALUES (?, ?)", [list(r) for r in rows])
    assert vector_scan.ORACLE_OP5.count("r <= 10") == 1
    assert found == Counter(base.execute(vector_scan.ORACLE_OP5.replace("r <= 10", f"r <= {k}")).fetchall())
    assert Counter(q for q, *_ in found.elements()) == {100: k, 200: k, 300: k}
