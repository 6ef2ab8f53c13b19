"""Typed graphs from records, pairs and triples."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.text import words
from ..model import GraphSpec, TypedGraph, label_id


def bipartite(pairs: DataFrame, t: str, key: str, u: str, label: str) -> TypedGraph:
    """Two types from (key, label) pairs; repeats make one edge of weight 1."""
    pairs = pairs.select(F.col(key).alias("x"), F.col(label).alias("label")).where("x is not null and label is not null").distinct()
    edges = pairs.select(F.lit(t).alias("t"), "x", F.lit(u).alias("u"), label_id(F.col("label")).alias("y"), F.lit(1.0).alias("w"))
    v = pairs.select(F.lit(t).alias("vtype"), F.col("x").alias("vid"), F.col("x").cast("string").alias("label")).distinct()
    v = v.unionByName(pairs.select(F.lit(u).alias("vtype"), label_id(F.col("label")).alias("vid"), "label").distinct())
    return TypedGraph((t, u), v, edges)


def from_spec(df: DataFrame, spec: GraphSpec) -> TypedGraph:
    """One type for the records and one for each attribute; missing attributes make no edge."""
    parts, labels = [], [df.select(F.lit(spec.record).alias("vtype"), F.col(spec.key).alias("vid"), F.col(spec.key).cast("string").alias("label")).distinct()]
    for name, (column, split) in spec.attributes.items():
        value = F.explode(words(F.col(column).cast("string"))) if split else F.col(column).cast("string")
        p = df.select(F.col(spec.key).alias("x"), value.alias("label")).where("label is not null").distinct()
        parts.append(p.select(F.lit(spec.record).alias("t"), "x", F.lit(name).alias("u"), label_id(F.col("label")).alias("y"), F.lit(1.0).alias("w")))
        labels.append(p.select(F.lit(name).alias("vtype"), label_id(F.col("label")).alias("vid"), "label").distinct())
    return TypedGraph((spec.record, *spec.attributes), reduce(DataFrame.unionByName, labels), reduce(DataFrame.unionByName, parts))


def to_triples(df: DataFrame, key: str, columns: list[str]) -> DataFrame:
    """Records as (s, p, o); nulls give no triple."""
    return df.unpivot([key], [F.col(c).cast("string").alias(c) for c in columns], "p", "o").where("o is not null").select(F.col(key).cast("string").alias("s"), "p", "o")


def from_triples(triples: DataFrame, record: str, predicates: dict[str, tuple[str, bool]]) -> TypedGraph:
    """predicates: predicate -> (vertex type, whether its objects are split into words). Subjects are numbers."""
    types = tuple(dict.fromkeys(t for t, _ in predicates.values()))
    parts = []
    for p, (t, split) in predicates.items():
        o = F.explode(words(F.col("o"))) if split else F.col("o")
        parts.append(triples.where(F.col("p") == p).select(F.col("s").cast("long").alias("x"), F.lit(t).alias("u"), o.alias("label")))
    every = reduce(DataFrame.unionByName, parts).distinct()
    v = triples.select(F.lit(record).alias("vtype"), F.col("s").cast("long").alias("vid"), F.col("s").alias("label")).distinct()
    v = v.unionByName(every.select(F.col("u").alias("vtype"), label_id(F.col("label")).alias("vid"), "label").distinct())
    e = every.select(F.lit(record).alias("t"), "x", "u", label_id(F.col("label")).alias("y"), F.lit(1.0).alias("w"))
    return TypedGraph((record, *types), v, e)
