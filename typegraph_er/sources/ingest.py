"""Sources and sinks."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: A line of three terms and a full stop: <s> <p> then <o> or "o".
TRIPLE = r'^\s*<([^>]*)>\s+<([^>]*)>\s+(?:<([^>]*)>|"((?:[^"\\]|\\.)*)"\S*)\s*\.\s*$'


def table(spark: SparkSession, folder: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{folder}/{name}.parquet")


def records(spark: SparkSession, path: str, fmt: str, schema: str, row_tag: str = "row") -> DataFrame:
    """CSV (with a header), JSON lines or XML with an explicit schema."""
    reader = spark.read.schema(schema)
    if fmt == "csv":
        return reader.option("header", True).csv(path)
    if fmt == "json":
        return reader.json(path)
    if fmt == "xml":
        return reader.option("rowTag", row_tag).xml(path)
    raise ValueError(f"unknown format {fmt!r}")


def triples(spark: SparkSession, path: str) -> DataFrame:
    """(s, p, o, o_kind) from lines of triples; other lines are left out."""
    line = spark.read.text(path).where(F.col("value").rlike(TRIPLE))
    part = lambda i: F.regexp_extract("value", TRIPLE, i)
    iri = part(3) != ""
    return line.select(part(1).alias("s"), part(2).alias("p"), F.when(iri, part(3)).otherwise(part(4)).alias("o"), F.when(iri, "iri").otherwise("literal").alias("o_kind"))


def jdbc(spark: SparkSession, url: str, name: str, column: str, low: int, high: int, parts: int, **options) -> DataFrame:
    """A table of a store, read in ranges of a numeric column."""
    return spark.read.jdbc(url, name, column=column, lowerBound=low, upperBound=high, numPartitions=parts, properties=options)


def props(c: Column, field: str = "k") -> Column:
    return F.get_json_object(c, f"$.{field}")


def save(df: DataFrame, path: str, fmt: str = "parquet", by: list[str] | None = None) -> None:
    """Parquet (partitioned by columns if given), CSV, or same-entity triples of pairs (x, y)."""
    if fmt == "parquet":
        (df.write.partitionBy(*by) if by else df.write).mode("overwrite").parquet(path)
    elif fmt == "csv":
        df.write.mode("overwrite").option("header", True).csv(path)
    elif fmt == "same_as":
        df.select(F.concat(F.lit("<"), F.col("x"), F.lit("> <sameAs> <"), F.col("y"), F.lit("> ."))).write.mode("overwrite").text(path)
    else:
        raise ValueError(f"unknown format {fmt!r}")
