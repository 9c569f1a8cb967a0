"""All registered queries of the sampling engine."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from .catalog import methods, ops, streams
from .catalog.registry import Query

MODULES = (methods.q, ops.q, streams.q)


def entry(spark: SparkSession, sf_dir: str) -> DataFrame:
    return methods.flagship(spark, sf_dir)


def queries() -> dict[str, Query]:
    return {name: f for m in MODULES for name, f in m.queries.items()}


def oracle_sql() -> dict[str, str]:
    return {name: s for m in MODULES for name, s in m.sql.items()}
