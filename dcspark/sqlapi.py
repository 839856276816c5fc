"""Results of discovery as views for SQL text."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from .discover import discover
from .functions import register


def discover_view(spark: SparkSession, table: str, view: str, **options) -> DataFrame:
    """Discovers over a table by name and leaves the constraints in a temporary view."""
    register(spark)
    out = discover(spark.table(table), **options)
    out.createOrReplaceTempView(view)
    return out
