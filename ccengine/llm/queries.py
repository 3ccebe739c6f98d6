"""The ten operators' queries and their DuckDB SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from ccengine.llm import bm25_search, license_templates, line_chunks, line_frequency, nbest_pieces, poisson_mix, simhash, superkmers, uniform_shards, warc_chunks


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    """opN_<name> by name."""
    return {
        "op1_license_templates": license_templates.query,
        "op2_line_chunk_dedup": line_chunks.query,
        "op3_simhash_covering": simhash.query,
        "op4_nbest_pieces": nbest_pieces.query,
        "op5_uniform_shards": uniform_shards.query,
        "op6_warc_chunk_table": warc_chunks.query,
        "op7_line_frequency_rules": line_frequency.query,
        "op8_poisson_mixing": poisson_mix.query,
        "op9_block_max_search": bm25_search.query,
        "op10_superkmer_dedup": superkmers.query,
    }


def oracle_sql() -> dict[str, str]:
    """SQL of those that SQL can express."""
    return {
        "op2_line_chunk_dedup": line_chunks.ORACLE,
        "op7_line_frequency_rules": line_frequency.ORACLE,
        "op8_poisson_mixing": poisson_mix.ORACLE,
        "op9_block_max_search": bm25_search.ORACLE,
    }
