"""Named queries of the rule engine, with an independent DuckDB statement for each where SQL can say it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from rulediv.workloads import apply_queries, experiments, mining_queries, operator_queries, quality_queries, relevance_queries, stream_queries

_PARTS = (quality_queries, mining_queries, relevance_queries, apply_queries, operator_queries, stream_queries, experiments)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {name: f for part in _PARTS for name, f in part.QUERIES.items()}


def oracle_sql() -> dict[str, str]:
    return {name: sql for part in _PARTS for name, sql in part.ORACLES.items()}


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mining_queries.QUERIES["q_topk_diverse_all"](spark, sf_dir)
