"""All registered queries of the library and their SQL twins."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from toptree.queries import relational, streams, workloads


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    return queries()["w4_hotkey"](spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return workloads.QUERIES | relational.QUERIES | streams.QUERIES


def oracle_sql() -> dict[str, str]:
    return workloads.ORACLE_SQL | relational.ORACLE_SQL | streams.ORACLE_SQL
