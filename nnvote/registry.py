"""The library's queries and their SQL, by name."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from nnvote.plans import relational, streams, votes, workloads

Query = Callable[[SparkSession, str], DataFrame]
MODULES = (votes, relational, streams, workloads)


def entry(spark: SparkSession, sf_dir: str) -> DataFrame:
    return votes.entry(spark, sf_dir)


def queries() -> dict[str, Query]:
    return {name: f for module in MODULES for name, f in module.QUERY.items()}


def oracle_sql() -> dict[str, str]:
    return {name: sql for module in MODULES for name, sql in module.SQL.items()}
