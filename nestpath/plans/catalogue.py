"""Every registered query of the library with the SQL that says the same, side by side."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from .paths_catalogue import answer, path_queries
from .table_catalogue import table_queries


def entry_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Parts bought by customers in debt: predicates, a long tail, one huge document in chunks."""
    return answer(spark, sf_dir, "ns4")


def _all() -> dict:
    return path_queries() | table_queries()


def core_queries() -> dict:
    return {name: query for name, (query, _) in _all().items()}


def core_oracles() -> dict[str, str]:
    return {name: sql for name, (_, sql) in _all().items() if sql}
