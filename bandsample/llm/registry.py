"""Queries of the ten operators, with DuckDB SQL where it can state the result."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from bandsample.llm import language_id, line_quality, matroska, mixing, near_join, piece_sampling, sharding, substring_dedup, toxicity, url_rules
from bandsample.llm.common import clear_staged, parquet

__all__ = ["clear_staged", "oracle_sql", "queries"]


def op1(spark: SparkSession, sf_dir: str) -> DataFrame:
    return matroska.media_digest(parquet(spark, sf_dir, "documents"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_matroska": op1,
        "op10_url_filter": url_rules.op10,
        "op8_mixing": mixing.op8,
        "op5_sharding": sharding.op5,
        "op6_substring_dedup": substring_dedup.op6,
        "op2_near_join": near_join.op2,
        "op4_langid": language_id.op4,
        "op7_toxicity": toxicity.op7,
        "op9_line_quality": line_quality.op9,
        "op3_sentencepiece": piece_sampling.op3,
    }


def oracle_sql() -> dict[str, str]:
    return {"op10_url_filter": url_rules.oracle(), "op8_mixing": mixing.oracle(), "op6_substring_dedup": substring_dedup.oracle(), "op2_near_join": near_join.oracle()}
