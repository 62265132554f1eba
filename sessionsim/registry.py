"""All registered queries of the similarity engine and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from .operators import relational
from .plans import bounded_queries, search_queries, stream_queries

_PARTS = (search_queries, bounded_queries, stream_queries)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {name: f for part in _PARTS for name, f in part.queries().items()} | relational.QUERIES


def oracle_sql() -> dict[str, str]:
    return {name: sql for part in _PARTS for name, sql in part.oracle_sql().items()} | relational.SQL


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    return queries()["orders_topk_step"](spark, sf_dir)
