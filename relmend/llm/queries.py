"""The operators as queries over the given tables, and their SQL where SQL can express them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from relmend.llm import exact_dedup, jaccard_join, language, license_scan, line_dedup, mixing, packing, revisits, topk, wrappers


def _over(table: str, operator: Callable[[DataFrame], DataFrame]) -> Callable[[SparkSession, str], DataFrame]:
    return lambda spark, sf_dir: operator(spark.read.parquet(f"{sf_dir}/{table}.parquet"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_line_dedup": _over("documents", line_dedup.line_digest),
        "op2_license_scan": _over("documents", license_scan.license_digest),
        "op3_revisit_resolution": _over("pages", revisits.revisit_digest),
        "op4_vector_packing": _over("documents", packing.pack_digest),
        "op5_wrapper_extraction": _over("pages", wrappers.extract_digest),
        "op6_chunk_recipe_dedup": _over("documents", exact_dedup.exact_digest),
        "op7_jaccard_join": _over("documents", jaccard_join.near_digest),
        "op8_exact_topk": _over("embeddings", topk.top_k_digest),
        "op9_source_mixing": _over("documents", mixing.mix_digest),
        "op10_language_id": _over("documents", language.language_digest),
    }


def oracle_sql() -> dict[str, str]:
    return {
        "op3_revisit_resolution": revisits.ORACLE,
        "op6_chunk_recipe_dedup": exact_dedup.ORACLE,
        "op7_jaccard_join": jaccard_join.ORACLE,
        "op8_exact_topk": topk.ORACLE,
        "op9_source_mixing": mixing.ORACLE,
    }
