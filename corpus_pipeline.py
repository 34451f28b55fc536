"""A training corpus in five stages: quality rules, near duplicates, repeated passages, mixing and packing.

Each stage takes ``(spark, docs, sf_dir)`` and works on all that the stage before it kept. All but the last return the
columns of ``documents``; the last returns the pieces of packed sequences.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from twotier.llm import mixing, near_dups, packing, quality, suffix_dedup
from twotier.llm.common import Scratch, documents, durable


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the base rules or the certified thresholds reject go."""
    return quality.keep_good(docs, documents(spark, sf_dir, "labels"))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near duplicates the document with the smallest id stays."""
    return near_dups.drop_near_duplicates(docs)


def repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Later copies of strings of 200 bytes go; documents of which nothing is left go with them."""
    return suffix_dedup.cut_repeats(docs)


def mixed_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each source's documents are taken as often as its target asks for."""
    return mixing.mix_documents(docs)


def packed_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents in sequences of at most 1024 tokens."""
    return packing.pack_documents(docs, added_tokens=True)


STAGES = [
    ("quality rules", quality_rules),
    ("MinHash near-dedup", near_duplicates),
    ("suffix-array dedup", repeated_passages),
    ("mixing sources to target weights", mixed_sources),
    ("packing", packed_sequences),
]

#: Certified thresholds, signatures, suffix order and the linear program have no form in SQL; tests/llm/test_stages.py holds every stage against a plain version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stages one after another; each result is a table, and goes when the next one is written."""
    docs = documents(spark, sf_dir)
    with Scratch() as tmp:
        for name, stage in STAGES[:-1]:
            before, docs = docs, tmp.durable(stage(spark, docs, sf_dir), "stage-" + name.replace(" ", "-"))
            if name != STAGES[0][0]:
                tmp.drop(before)
        name, stage = STAGES[-1]
        return durable(stage(spark, docs, sf_dir), "stage-" + name)
