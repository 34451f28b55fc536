"""Queries and oracles of this package, for __spark_entry__.py."""

from __future__ import annotations

from twotier.llm import html, licenses, mixing, near_dups, packing, quality, quotations, sharding, suffix_dedup, vector_scan


def queries():
    return {
        "op1_shard_prefix_sums": sharding.op1_shard_prefix_sums,
        "op2_style_tree_text": html.op2_style_tree_text,
        "op3_license_rules": licenses.op3_license_rules,
        "op4_quotation_links": quotations.op4_quotation_links,
        "op5_approximation_file": vector_scan.op5_approximation_file,
        "op6_pack_sequences": packing.op6_pack_sequences,
        "op7_repeated_spans": suffix_dedup.op7_repeated_spans,
        "op8_quality_rules": quality.op8_quality_rules,
        "op9_hamming_join": near_dups.op9_hamming_join,
        "op10_mix_sources": mixing.op10_mix_sources,
    }


def oracle_sql():
    return {
        "op1_shard_prefix_sums": sharding.ORACLE_OP1,
        "op5_approximation_file": vector_scan.ORACLE_OP5,
        "op7_repeated_spans": suffix_dedup.ORACLE_OP7,
        "op9_hamming_join": near_dups.ORACLE_OP9,
        "op10_mix_sources": mixing.ORACLE_OP10,
    }
