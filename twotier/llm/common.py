"""What several operators share: durable intermediate tables, stable hashes and source order."""

from __future__ import annotations

import os
import re
import tempfile
import uuid
from collections.abc import Iterable, Iterator

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: ASCII white space and its complement, as regular expressions of Java and RE2.
SPACE = r"[\x20\x09-\x0D]"
WORD = r"[^\x20\x09-\x0D]+"
#: Bits of ``stable_hash``.
HASH_BITS = 60


def shared_dir(spark: SparkSession) -> str:
    """The folder for tables that outlive a stage: the one the cluster names, or else one in its warehouse.

    Only a session whose executors are threads of this process, as in tests, takes the temporary folder of the machine.
    """
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        alone = re.fullmatch(r"local(\[[^,\]]*(,[^\]]*)?\])?", spark.sparkContext.master)
        base = os.path.join(tempfile.gettempdir(), "twotier-shared") if alone else spark.conf.get("spark.sql.warehouse.dir")
    return f"{base.rstrip('/')}/twotier-{spark.sparkContext.applicationId}"


def _write(df: DataFrame, name: str) -> tuple[DataFrame, str]:
    path = f"{shared_dir(df.sparkSession)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path), path


def durable(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` as Parquet in the shared folder and read it back.

    It cuts lineage as a checkpoint does, survives the loss of executors, and gives later joins the real size.
    The folder belongs to the application and may be removed once it has ended.
    """
    return _write(df, name)[0]


class Scratch:
    """Durable tables that go when the block ends: what is returned from it must not read them.

    ``with Scratch() as tmp: ... return durable(result, ...)``; ``tmp.drop`` lets a table go earlier.
    """

    def __init__(self):
        self.paths: dict[int, tuple[DataFrame, str]] = {}

    def __enter__(self) -> Scratch:
        return self

    def __exit__(self, *_) -> None:
        self.drop(*[df for df, _ in self.paths.values()])

    def durable(self, df: DataFrame, name: str) -> DataFrame:
        out, path = _write(df, name)
        self.paths[id(out)] = out, path
        return out

    def drop(self, *tables: DataFrame) -> None:
        for df in tables:
            _, path = self.paths.pop(id(df))
            remove(df.sparkSession, path)


def remove(spark: SparkSession, path: str) -> None:
    """Delete a folder in whatever store holds it."""
    folder = spark._jvm.org.apache.hadoop.fs.Path(path)
    folder.getFileSystem(spark._jsc.hadoopConfiguration()).delete(folder, True)


def lean(batches: Iterable, rows: int = 2048) -> Iterator:
    """The batches of a Python worker in slices; freed memory goes back to the system after each.

    Idle workers stay for later tasks, and what they keep is missing to the others of their executor.
    """
    import ctypes

    import pyarrow as pa

    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    for batch in batches:
        arrow = isinstance(batch, pa.RecordBatch)
        n = batch.num_rows if arrow else len(batch)
        for at in range(0, max(1, n), rows):
            yield batch.slice(at, rows) if arrow else batch.iloc[at : at + rows]
        batch = None
        pa.default_memory_pool().release_unused()
        if trim:
            trim(0)


def stable_hash(*parts: Column) -> Column:
    """60 bits of the md5 of the parts joined by ``:`` (null: empty); the same in any SQL engine."""
    joined = F.concat_ws(":", *[F.coalesce(p.cast("string"), F.lit("")) for p in parts])
    return F.conv(F.substring(F.md5(joined), 1, 15), 16, 10).cast("long")


def documents(spark: SparkSession, sf_dir: str, table: str = "documents") -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


#: Bits of the filter of ``maybe_in``.
FILTER_BITS = 23


def maybe_in(df: DataFrame, key: str, wanted: DataFrame, invert: bool = False) -> DataFrame:
    """Rows of which the key may be among the keys of ``wanted`` (or, inverted, surely is not).

    A bitmap over hashed keys is broadcast: at most ``2 ** (FILTER_BITS - 6)`` rows of a word each, whatever the input.
    It spares a later join the shuffle of rows that cannot match; where keys are so many that it fills up, it only stops helping.
    """

    def place(x: Column) -> Column:
        return F.pmod(F.xxhash64(x), F.lit(1 << FILTER_BITS))

    words = wanted.select(place(F.col(wanted.columns[0])).alias("_p")).groupBy(F.shiftright("_p", 6).alias("_word")).agg(F.bit_or(F.expr("shiftleft(1L, cast(_p & 63 as int))")).alias("_bits"))
    rows = df.withColumn("_p", place(F.col(key))).join(F.broadcast(words), F.shiftright(F.col("_p"), 6) == F.col("_word"), "left" if invert else "inner")
    hit = F.expr("(shiftrightunsigned(_bits, cast(_p & 63 as int)) & 1) = 1")
    return rows.where(~F.coalesce(hit, F.lit(False)) if invert else hit).drop("_p", "_word", "_bits")
