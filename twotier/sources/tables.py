"""Inputs, derived inputs and the two published tables."""

from __future__ import annotations

import os
import re
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from twotier.functions.columns import money
from twotier.functions.hashing import stable_hash


def load(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that the cluster names, or else one in its warehouse; the temporary folder of the machine only where executors are threads of this process."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        alone = re.fullmatch(r"local(\[[^,\]]*(,[^\]]*)?\])?", spark.sparkContext.master)
        base = os.path.join(tempfile.gettempdir(), "twotier-shared") if alone else spark.conf.get("spark.sql.warehouse.dir")
    return f"{base.rstrip('/')}/twotier-{spark.sparkContext.applicationId}"


def saved(df: DataFrame, name: str = "step") -> DataFrame:
    """``df`` as a table in the cluster's shared folder: cuts lineage and survives lost executors."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    _paths[id(out)] = out, path
    return out


#: Saved tables that ``forget`` may remove.
_paths: dict[int, tuple[DataFrame, str]] = {}


def forget(*tables: DataFrame) -> None:
    """Remove saved tables that nothing reads any more; others are left alone."""
    for df in tables:
        if (found := _paths.pop(id(df), None)) is not None:
            spark = df.sparkSession
            folder = spark._jvm.org.apache.hadoop.fs.Path(found[1])
            folder.getFileSystem(spark._jsc.hadoopConfiguration()).delete(folder, True)


# Query-record graphs


def order_part(spark: SparkSession, sf_dir: str, since: str | None = None, until: str | None = None) -> DataFrame:
    lines = load(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("query"), F.col("l_partkey").alias("record"))
    if since or until:
        orders = load(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("query"), "o_orderdate")
        orders = orders.where(F.lit(True) if not since else F.col("o_orderdate") >= since).where(F.lit(True) if not until else F.col("o_orderdate") < until)
        lines = lines.join(orders, "query").drop("o_orderdate")
    return lines.distinct()


def cust_part(spark: SparkSession, sf_dir: str, since: str | None = None, until: str | None = None) -> DataFrame:
    orders = load(spark, sf_dir, "orders").where(F.lit(True) if not since else F.col("o_orderdate") >= since).where(F.lit(True) if not until else F.col("o_orderdate") < until)
    lines = load(spark, sf_dir, "lineitem").select("l_orderkey", F.col("l_partkey").alias("record"))
    return orders.select(F.col("o_orderkey").alias("l_orderkey"), F.col("o_custkey").alias("query")).join(lines, "l_orderkey").select("query", "record").distinct()


def events_with_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "events").withColumn("k", F.get_json_object("props", "$.k").cast("int"))


def user_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    return events_with_k(spark, sf_dir).select(F.col("user_id").alias("query"), F.col("k").cast("long").alias("record")).distinct()


def doc_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Distinct words of two letters or more of every document: ``query, record``."""
    # One file is often one task, and splitting texts is slow.
    words = load(spark, sf_dir, "documents").select("doc_id", "text").repartition("doc_id").select(F.col("doc_id").alias("query"), F.explode(F.array_distinct(F.split(F.lower("text"), r"[^\p{L}]+"))).alias("record"))
    return words.where(F.length("record") >= 2).distinct()


# Friendship graphs: ``src < dst, w``


def cust_friend(spark: SparkSession, sf_dir: str, min_shared: int = 4, until: str | None = None) -> DataFrame:
    from twotier.operators.graph import co_access_graph

    bip = cust_part(spark, sf_dir, until=until)
    return co_access_graph(bip.select(F.col("record").alias("query"), F.col("query").alias("record")), min_shared)


def doc_friend(spark: SparkSession, sf_dir: str, most: int | None = 20) -> DataFrame:
    """Documents that share words of ``most`` documents at most; without it, any words."""
    from twotier.operators.graph import co_access_graph

    words = saved(doc_words(spark, sf_dir), "words")  # read four times
    rare = words.groupBy("record").agg(F.count(F.lit(1)).alias("n")).where(F.col("n").between(2, most) if most else F.col("n") >= 2).select("record")
    return co_access_graph(words.join(rare, "record").select(F.col("record").alias("query"), F.col("query").alias("record")), 1)


# Access traces: ``ts, user, record, bytes``


def trace_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    orders = load(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), F.col("o_orderdate").alias("ts"), F.col("o_custkey").alias("user"))
    sizes = load(spark, sf_dir, "part").select(F.col("p_partkey").alias("record"), F.col("p_size").cast("long").alias("bytes"))
    lines = load(spark, sf_dir, "lineitem").select("l_orderkey", F.col("l_partkey").alias("record"), F.col("l_linenumber").alias("line"))
    return orders.join(lines, "l_orderkey").join(sizes, "record").select("ts", "user", "record", "bytes", (F.col("l_orderkey") * 1000 + F.col("line")).alias("seq"))


def trace_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    return events_with_k(spark, sf_dir).select("ts", F.col("user_id").alias("user"), F.col("k").cast("long").alias("record"), F.length("props").cast("long").alias("bytes"), F.col("event_id").alias("seq"))


def trace_docs(spark: SparkSession, sf_dir: str, days: int = 30) -> DataFrame:
    """A structured trace: documents read their words, in an order and on days given by a stable hash."""
    rows = doc_words(spark, sf_dir).withColumn("seq", stable_hash(F.concat_ws("#", F.col("query").cast("string"), "record"), "23"))
    ts = F.expr(f"timestamp_ntz '2024-01-01 00:00:00' + make_dt_interval(cast(seq % {days} as int))")
    return rows.select(ts.alias("ts"), F.col("query").alias("user"), "record", F.length("record").cast("long").alias("bytes"), "seq")


# Components


def components(spark: SparkSession, n: int, weights: list[int] | None = None) -> DataFrame:
    return spark.range(n).select(F.col("id").cast("int").alias("component"), (F.element_at(F.array(*[F.lit(w) for w in weights]), F.col("id").cast("int") + 1) if weights else F.lit(1)).cast("long").alias("weight"), F.lit(True).alias("online"))


def supplier_components(spark: SparkSession, sf_dir: str) -> DataFrame:
    weight = 1 + F.floor(F.greatest(F.col("s_acctbal"), F.lit(0.0)) / 1000)
    return load(spark, sf_dir, "supplier").select(F.col("s_suppkey").cast("int").alias("component"), weight.cast("long").alias("weight"), F.lit(True).alias("online"))


def component_file(spark: SparkSession, path: str, fmt: str = "csv") -> DataFrame:
    """Desired loads kept by operators as CSV (with header) or JSON lines: ``component, weight, online``."""
    reader = spark.read.schema("component int, weight long, online boolean")
    return reader.option("header", True).csv(path) if fmt == "csv" else reader.json(path)


def latency_sample(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "events").select("event_id", "value")


def weekly_part_load(spark: SparkSession, sf_dir: str) -> DataFrame:
    orders = load(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), F.date_trunc("week", F.col("o_orderdate")).alias("week"))
    lines = load(spark, sf_dir, "lineitem").select("l_orderkey", F.col("l_partkey").alias("key"), money(F.col("l_quantity")).alias("load"))
    return orders.join(lines, "l_orderkey").groupBy("week", "key").agg(F.sum("load").alias("load"))


# Published tables


def publish(df: DataFrame, path: str, version: int, by: str | None = None) -> None:
    """A new version beside the older ones; a repeated publication of a version replaces it."""
    writer = df.repartition(by).sortWithinPartitions(by).write if by else df.write
    writer.mode("overwrite").parquet(f"{path}/version={version:09d}")


def latest(spark: SparkSession, path: str, version: int | None = None) -> DataFrame:
    """The newest version (or the newest up to ``version``); the partition filter reads no other."""
    table = spark.read.parquet(path)
    newest = table.select(F.max("version")) if version is None else table.where(F.col("version") <= version).select(F.max("version"))
    return table.where(F.col("version") == newest.first()[0]).drop("version")


def publish_bucketed(df: DataFrame, table: str, key: str, buckets: int) -> None:
    """A bucketed catalogue table: lookups of a key read one bucket, joins on the key need no shuffle."""
    df.repartition(buckets, key).write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(table)


def write_sharded(records: DataFrame, placed: DataFrame, path: str, key: str = "key") -> None:
    """Records in a folder for each component, so that a query reads as many folders as its fanout."""
    records.join(placed.select(key, "component"), key).repartition("component").write.mode("overwrite").partitionBy("component").parquet(path)
