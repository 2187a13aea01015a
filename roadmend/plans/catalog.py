"""Every query by name, with the SQL that says the same for another engine."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from roadmend.plans import oracles, relational, streams, workloads

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = workloads.QUERIES | relational.QUERIES | streams.QUERIES
ORACLE_SQL: dict[str, str] = {k: v for k, v in (oracles.SQL | relational.SQL | streams.SQL).items() if k in QUERIES}


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The whole refinement of the prior map, scored against the reference."""
    return workloads.buffer_table(spark, sf_dir)
