"""Stable hashes: equal on every engine, run and retry."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

BITS = 60
PLACEMENT, INITIAL, MISSING, RING, DAMPING = "7", "11", "13", "17", "19"


def stable_hash(key: Column, salt: str | int = PLACEMENT) -> Column:
    """60 bits of ``md5(salt:key)`` as BIGINT."""
    return F.conv(F.substring(F.md5(F.concat(F.lit(f"{salt}:"), key.cast("string"))), 1, 15), 16, 10).cast("long")


def unit_hash(key: Column, salt: str | int) -> Column:
    """Uniform in [0, 1)."""
    return stable_hash(key, salt) / F.lit(float(1 << BITS))


def hash_group(key: Column, n: int, salt: str | int = PLACEMENT) -> Column:
    return F.pmod(stable_hash(key, salt), F.lit(n)).cast("int")


def missing_group(key: Column, n_groups: int, salt: str | int = MISSING) -> Column:
    """Group of a key that the table lacks; the same for every lookup of the key."""
    return hash_group(key, n_groups, salt)


def register_sql(spark, n_groups: int) -> None:
    """The same rules for SQL users, as inlined SQL functions."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION stable_hash(k STRING, salt STRING) RETURNS BIGINT RETURN cast(conv(substring(md5(concat(salt, ':', k)), 1, 15), 16, 10) AS BIGINT)")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION missing_group(k STRING) RETURNS INT RETURN cast(pmod(stable_hash(k, '{MISSING}'), {n_groups}) AS INT)")
