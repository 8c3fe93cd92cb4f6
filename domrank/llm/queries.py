"""Registration of the training-data operators' queries."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import ann, chat, decontam, packing, pii, quality, simhash, sstable, tokencount, toxicity


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    """opN_<name>: each operator over its whole table."""
    return {
        "op1_pruned_graph": ann.query,
        "op2_toxic_neighbours": toxicity.query,
        "op3_pack_hilbert": packing.query,
        "op4_token_counts": tokencount.query,
        "op5_quality_trees": quality.query,
        "op6_perspective_rotation": chat.query,
        "op7_segment_popcounts": simhash.query,
        "op8_positional_index": decontam.query,
        "op9_sorted_shards": sstable.query,
        "op10_personal_data": pii.query,
    }


def oracle_sql() -> dict[str, str]:
    """DuckDB SQL where SQL can express a query."""
    return {
        "op6_perspective_rotation": chat.ORACLE,
        "op8_positional_index": decontam.ORACLE,
    }
