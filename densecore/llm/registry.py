"""The subpackage's queries and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from densecore.llm import block_naming, jaccard_join, language_id, line_dedup, mixing, packing, projection_dedup, sharding, toxicity, wrappers

_QUERIES = {
    "op1_adaptive_prefix_join": jaccard_join,
    "op2_sorted_projections": projection_dedup,
    "op3_block_naming": block_naming,
    "op4_subword_softmax": toxicity,
    "op5_union_free_wrappers": wrappers,
    "op6_concatenate_and_cut": packing,
    "op7_line_hashing": line_dedup,
    "op8_naive_bayes": language_id,
    "op9_systematic_mixing": mixing,
    "op10_feistel_sharding": sharding,
}


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {name: module.query for name, module in _QUERIES.items()}


def oracle_sql() -> dict[str, str]:
    return {name: module.ORACLE for name, module in _QUERIES.items() if getattr(module, "ORACLE", None)}
