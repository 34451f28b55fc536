"""The operators' own outputs beyond the digests: shard folders, chat lines and sequences."""

from pyspark.sql import functions as F

from twotier.llm import packing, quotations, sharding


def test_shards_are_written_in_order(spark, tmp_path):
    docs = spark.createDataFrame([(i, f"text {i} " * (i % 7)) for i in range(50)] + [(None, None)], "doc_id long, text string")
    sharding.write_shards(docs, 4, str(tmp_path / "s"))
    back = spark.read.parquet(str(tmp_path / "s"))
    assert back.count() == 51 and {r["shard_no"] for r in back.select("shard_no").distinct().collect()} == {0, 1, 2, 3}
    want = {(r["doc_id"], r["shard"], r["slot"]) for r in sharding.assign_shards(docs, 4).collect()}
    assert {(r["doc_id"], r["shard_no"], r["slot_no"]) for r in back.collect()} == want


def test_chat_lines(spark):
    rows = [(1, 0, "user", "Is this a question that is long enough?"), (1, 1, None, "> Is this a question that is long enough?\nYes.")]
    lines = quotations.chat_lines(quotations.format_conversations(spark.createDataFrame(rows, "conv_id long, turn int, role string, text string"))).orderBy("position")
    assert [r["line"] for r in lines.collect()] == ["<|user|>\nIs this a question that is long enough?", "<|unknown|>\nYes."]


def test_sequences_hold_the_ids(spark):
    docs = spark.createDataFrame([(i, "word " * (50 * i)) for i in range(8)], "doc_id long, text string")
    placed = packing.pack(packing.pieces(docs, packing.default_tokenizer(), 128, with_ids=True), 128)
    found = packing.sequences(placed).collect()
    assert sum(s["fill"] for s in found) == placed.agg(F.sum("length")).first()[0] and all(s["fill"] <= 128 for s in found)
    assert all(sum(len(p["ids"]) for p in s["pieces"]) == 4 * s["fill"] for s in found)
