"""All queries of the engine, gathered from the modules that register them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from tandem.plans import catalog_audience, catalog_content, catalog_evaluation, catalog_operators  # noqa: F401
from tandem.streaming import catalog as stream_catalog  # noqa: F401
from tandem.registry import ORACLE_SQL, QUERIES

__all__ = ["ORACLE_SQL", "QUERIES", "flagship"]


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    return QUERIES["m53"](spark, sf_dir)
