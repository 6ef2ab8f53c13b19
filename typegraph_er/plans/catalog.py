"""Every registered query of the library itself, with its oracle."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from . import citations, others, products, star

QUERIES: dict = {**products.QUERIES, **citations.QUERIES, **star.QUERIES, **others.QUERIES}
SQL: dict[str, str] = {**products.SQL, **citations.SQL, **star.SQL, **others.SQL}


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Entities of the product workload."""
    return products.m15_entities(spark, sf_dir)
