"""Registry of the training-data queries and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from ..session import ship
from . import decontamination, exact_dedup, language_model, line_dedup, near_dedup, packing, pii, suffix_dedup, token_counts, toxicity

_QUERIES = {
    f.__name__: f
    for f in (
        packing.op1_packing,
        near_dedup.op2_simhash_near_dedup,
        line_dedup.op3_line_dedup,
        line_dedup.op3_line_runs,
        suffix_dedup.op4_suffix_array_dedup,
        token_counts.op5_token_counts,
        toxicity.op6_toxicity,
        decontamination.op7_benchmark_decontamination,
        language_model.op8_lm_scoring,
        pii.op9_pii,
        exact_dedup.op10_exact_dedup,
    )
}

SQL = {
    "op3_line_dedup": line_dedup.SQL,
    "op3_line_runs": line_dedup.RUNS_SQL,
    "op7_benchmark_decontamination": decontamination.SQL,
    "op10_exact_dedup": exact_dedup.SQL,
}


def _shipped(query: Callable[[SparkSession, str], DataFrame]) -> Callable[[SparkSession, str], DataFrame]:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        ship(spark)
        return query(spark, sf_dir)

    return run


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {name: _shipped(f) for name, f in _QUERIES.items()}


def oracle_sql() -> dict[str, str]:
    return dict(SQL)
