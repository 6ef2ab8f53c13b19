"""Relational pieces: sparse products as join and sum, restrictions, closures."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .components import components  # noqa: F401


def matmul(a: DataFrame, b: DataFrame, on: list[str], keys: list[str], value: Column, support: DataFrame | None = None) -> DataFrame:
    """Sum of value over the join of a and b on `on`, by keys; only keys in support if given."""
    out = a.join(b, on).groupBy(*keys).agg(F.sum(value).alias("value"))
    return out if support is None else out.join(support.select(*keys).distinct(), keys, "left_semi")


def project(df: DataFrame, columns: list[str]) -> DataFrame:
    return df.select(*columns)


def require(df: DataFrame, columns: list[str]) -> DataFrame:
    """Rows in which all columns are present."""
    for c in columns:
        df = df.where(F.col(c).isNotNull())
    return df


def restrict(df: DataFrame, keys: DataFrame, on: list[str]) -> DataFrame:
    return df.join(keys, on, "left_semi")


def drop(df: DataFrame, keys: DataFrame, on: list[str]) -> DataFrame:
    return df.join(keys, on, "left_anti")
