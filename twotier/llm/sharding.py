"""Sharding by global byte-size prefix sums, with DataFrame functions only.

Rows are put in the order of a stable hash of (doc_id, size, checksum of the text), which is uniform whatever the ids
look like, so the leading bits of the hash deal the rows evenly over a fixed number of buckets. Each bucket's total is
summed on its own; the running sum of those few totals gives every bucket its global offset, and a window inside the
bucket gives every row its own. The axis of bytes is then cut at equal targets: a row belongs to the shard in which its
middle byte lies, so shards are contiguous in that order and differ from the mean by less than one document.

Rows equal in id and text are counted before they are shuffled and unfolded again after they were placed, in blocks
that are dealt over the tasks; a key that holds a third of all rows therefore costs one row until then.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from twotier.llm.common import HASH_BITS, durable, stable_hash

#: Repetitions of one row that a task unfolds at once.
BLOCK = 10_000


def assign_shards(docs: DataFrame, n_shards: int, id_col: str = "doc_id", text_col: str = "text", framing: int = 8, bucket_bits: int = 12) -> DataFrame:
    """Shard of every row: ``doc_id, size, text_crc32, shard, slot, first_byte``.

    ``size`` is the UTF-8 length of the text plus ``framing``; a null text counts as empty (checksum 0). ``slot`` is the
    row's place in its shard, gapless from 0. Equal rows are interchangeable and get adjacent slots. An empty table
    gives an empty result; with fewer rows than shards some shards stay empty. Other columns are ignored.
    """
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    rows = docs.select(F.col(id_col).alias("doc_id"), (F.octet_length(text).cast("long") + framing).alias("size"), F.crc32(text).alias("text_crc32"))
    rows = rows.groupBy("doc_id", "size", "text_crc32").agg(F.count(F.lit(1)).alias("n"))
    rows = rows.withColumn("h", stable_hash(F.col("doc_id"), F.col("size"), F.col("text_crc32"))).withColumn("bucket", F.shiftrightunsigned("h", HASH_BITS - bucket_bits).cast("int"))
    rows = durable(rows, "shard-rows")

    totals = rows.groupBy("bucket").agg(F.sum(F.col("n") * F.col("size")).alias("bytes"), F.sum("n").alias("count"))
    before = Window.orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)  # over 2 ** bucket_bits rows at most
    every = Window.orderBy("bucket").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    offsets = totals.select(
        "bucket",
        F.coalesce(F.sum("bytes").over(before), F.lit(0)).alias("byte_offset"),
        F.coalesce(F.sum("count").over(before), F.lit(0)).alias("row_offset"),
        F.sum("bytes").over(every).alias("all_bytes"),
    )

    inside = Window.partitionBy("bucket").orderBy("h", "doc_id", "size", "text_crc32").rowsBetween(Window.unboundedPreceding, -1)
    placed = rows.withColumn("byte_before", F.coalesce(F.sum(F.col("n") * F.col("size")).over(inside), F.lit(0))).withColumn("row_before", F.coalesce(F.sum("n").over(inside), F.lit(0)))
    placed = placed.join(F.broadcast(offsets), "bucket").select(
        "doc_id", "size", "text_crc32", "n", "all_bytes",
        (F.col("byte_before") + F.col("byte_offset")).alias("start"), (F.col("row_before") + F.col("row_offset")).alias("row"),
    )
    placed = durable(placed, "shard-places")

    single = placed.where("n = 1").withColumn("copy", F.lit(0).cast("long"))
    blocks = placed.where("n > 1").withColumn("block", F.explode(F.expr(f"sequence(0L, n - 1, {BLOCK}L)")))
    blocks = blocks.repartition("doc_id", "text_crc32", "block")
    several = blocks.withColumn("copy", F.explode(F.expr(f"sequence(block, least(n, block + {BLOCK}L) - 1)"))).drop("block")
    each = single.unionByName(several).select(
        "doc_id", "size", "text_crc32", "all_bytes", (F.col("row") + F.col("copy")).alias("row"), (F.col("start") + F.col("copy") * F.col("size")).alias("first_byte")
    )
    cut = F.expr(f"cast(least({n_shards - 1}, (cast(2 * first_byte + size as decimal(38,0)) * {n_shards}) div (2 * all_bytes)) as int)")
    each = each.withColumn("shard", cut)
    first = each.groupBy("shard").agg(F.min("row").alias("first_row"))  # a row for each shard
    return each.join(F.broadcast(first), "shard").select("doc_id", "size", "text_crc32", "shard", (F.col("row") - F.col("first_row")).alias("slot"), "first_byte")


def write_shards(docs: DataFrame, n_shards: int, path: str, id_col: str = "doc_id", text_col: str = "text") -> None:
    """Write the rows with distinct (id, text) into one folder for each shard, ordered by slot in each file."""
    plan = assign_shards(docs, n_shards, id_col, text_col).groupBy("doc_id", "size", "text_crc32").agg(F.min("shard").alias("shard"), F.min("slot").alias("slot"))
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    keyed = docs.withColumns({"_crc": F.crc32(text), "_id": F.col(id_col)})
    joined = keyed.join(plan, keyed["_id"].eqNullSafe(plan["doc_id"]) & (keyed["_crc"] == plan["text_crc32"])).drop(plan["doc_id"], plan["text_crc32"], plan["size"])
    joined.drop("_crc", "_id").withColumnsRenamed({"shard": "shard_no", "slot": "slot_no"}).repartitionByRange("shard_no", "slot_no").sortWithinPartitions("shard_no", "slot_no").write.partitionBy("shard_no").parquet(path)


def op1_shard_prefix_sums(spark, sf_dir):
    from twotier.llm.common import documents

    out = assign_shards(documents(spark, sf_dir), 24)
    return out.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


def _crc_table() -> list[int]:
    """The byte table of the usual 32-bit cyclic redundancy check, from its polynomial."""
    out = []
    for c in range(256):
        for _ in range(8):
            c = c >> 1 ^ (0xEDB88320 if c & 1 else 0)
        out.append(c)
    return out


#: All rows in the order of their hash, cut where the middle of a row passes an equal share of the bytes.
ORACLE_OP1 = f"""
WITH t AS (SELECT {_crc_table()}::BIGINT[] AS tab),
d AS (SELECT doc_id, octet_length(encode(coalesce(text, ''))) + 8 AS size, list_prepend(4294967295::BIGINT, list_transform(regexp_extract_all(hex(encode(coalesce(text, ''))), '..'), lambda x: CAST('0x' || x AS BIGINT))) AS bytes FROM documents),
c AS MATERIALIZED (SELECT doc_id, CAST(size AS BIGINT) AS size, xor(list_reduce(bytes, lambda c, x: xor(c >> 8, tab[(xor(c, x) & 255) + 1])), 4294967295::BIGINT) AS text_crc32 FROM d, t),
h AS (SELECT *, ('0x' || substr(md5(coalesce(CAST(doc_id AS VARCHAR), '') || ':' || size || ':' || text_crc32), 1, 15))::BIGINT AS h FROM c),
o AS (SELECT *, row_number() OVER w - 1 AS r, coalesce(sum(size) OVER (w ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS start, sum(size) OVER () AS total FROM h WINDOW w AS (ORDER BY h, doc_id NULLS FIRST, size, text_crc32)),
s AS (SELECT *, CAST(least(23, ((2 * start + size) * 24) // (2 * total)) AS INTEGER) AS shard FROM o)
SELECT doc_id, size, text_crc32, 'bytes' AS law, shard, CAST(r - min(r) OVER (PARTITION BY shard) AS BIGINT) AS slot, CAST(NULL AS INTEGER) AS grown_shard FROM s
"""
