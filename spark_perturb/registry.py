"""All queries of the engine, by name."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from spark_perturb.workloads import queries_core, queries_rel

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = queries_core.QUERIES | queries_rel.QUERIES
ORACLE_SQL: dict[str, str] = queries_core.ORACLE_SQL | queries_rel.ORACLE_SQL


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events' binned values, randomized over their whole domain, and their histogram estimated from that alone."""
    return queries_core.reconstruct_whole(spark, sf_dir)
