"""Cost measures: sizes, densities, operation counts, search effort, growth."""

from __future__ import annotations

import math
import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import TypedGraph


def graph_stats(g: TypedGraph) -> DataFrame:
    """One row: types, vertices, edges, and the comparisons of a brute-force matcher over all types."""
    v = g.vertices.groupBy("vtype").agg(F.countDistinct("vid").alias("n"))
    a = v.agg(F.count(F.lit(1)).alias("types"), F.sum("n").alias("vertices"), F.sum(F.expr("n * (n - 1) div 2")).alias("mapping"))
    return a.join(g.edges.agg(F.count(F.lit(1)).alias("edges"))).select("types", "vertices", "edges", "mapping")


def density(g: TypedGraph) -> DataFrame:
    """(t, nnz, share): stored similarities, and their share of all ordered pairs of the type."""
    n = g.vertices.groupBy(F.col("vtype").alias("t")).agg(F.countDistinct("vid").alias("n"))
    s = g.similarities().groupBy("t").agg(F.count(F.lit(1)).alias("nnz"))
    return n.join(s, "t", "left").select("t", F.coalesce("nnz", F.lit(0)).alias("nnz"), F.when(F.col("n") > 1, F.coalesce("nnz", F.lit(0)) / (F.col("n") * (F.col("n") - 1).cast("double"))).otherwise(0.0).alias("share"))


def predict(g: TypedGraph, p: DataFrame | None = None) -> DataFrame:
    """(operator, t, u, dense, sparse): operation counts of each membership and link update.

    p: (t, p), (t, u, q) not needed: super links are taken as min(m, p_t p_u). Without p the
    start's p = n holds.
    """
    n = g.vertices.groupBy(F.col("vtype").alias("t")).agg(F.countDistinct("vid").cast("double").alias("n"))
    n = n.join(p.select("t", F.col("p").cast("double").alias("p")), "t") if p is not None else n.withColumn("p", F.col("n"))
    m = g.edges.groupBy("t", "u").agg(F.count(F.lit(1)).cast("double").alias("m"))
    nnz = n.join(g.similarities().groupBy("t").agg(F.count(F.lit(1)).cast("double").alias("nnz")), "t", "left").select("t", "n", "p", F.coalesce("nnz", F.lit(0.0)).alias("nnz"))
    other = n.select(F.col("t").alias("u"), F.col("n").alias("n2"), F.col("p").alias("p2"))
    both = m.join(nnz, "t").join(other, "u").withColumn("q", F.least("m", F.col("p") * F.col("p2")))
    link = both.select(F.lit("links").alias("operator"), "t", "u", F.expr("n * p * p + p * (n * n2 + p2 * n2 + p * p2)").alias("dense"), F.expr("n * p * p + p * (m + q + p * n2)").alias("sparse"))
    part = both.groupBy("t").agg(F.sum(F.expr("n * p + p * p2")).alias("a"), F.sum(F.expr("m + n * q")).alias("b"))
    member = nnz.join(part, "t", "left").select(F.lit("members").alias("operator"), "t", F.lit("").alias("u"), F.expr("n * n * p + n * coalesce(a, 0)").alias("dense"), F.expr("nnz * p + coalesce(b, 0)").alias("sparse"))
    bound = both.agg(F.sum(F.expr("n * n2 * (p + p2)")).alias("d"), F.sum(F.expr("m + q * (n + n2)")).alias("s")).join(nnz.agg(F.sum(F.expr("n * n * p")).alias("d2")))
    total = bound.select(F.lit("sweep_bound").alias("operator"), F.lit("").alias("t"), F.lit("").alias("u"), (F.col("d") + F.col("d2")).alias("dense"), F.col("s").alias("sparse"))
    search = nnz.agg(F.sum(F.expr("p * n")).alias("x")).select(F.lit("search").alias("operator"), F.lit("").alias("t"), F.lit("").alias("u"), F.col("x").alias("dense"), F.col("x").alias("sparse"))
    return member.unionByName(link).unionByName(total).unionByName(search)


def search_effort(method: str, p: list[int]) -> float:
    """Candidates looked at in one round of a search over numbers of super nodes."""
    return {
        "removal": float(sum(p)),
        "merging": float(sum(x * x for x in p)),
        "merging_heap": sum(x * math.log2(max(x, 2)) for x in p),
        "splitting": float(sum(p)),
        "enumeration": float(math.prod(p)),
    }[method]


def scaling(fn: Callable[[float], int], fractions: list[float]) -> list[tuple[float, int, float]]:
    """[(fraction, size, seconds)] of fn, which runs on a fraction and returns the size."""
    out = []
    for f in fractions:
        began = time.perf_counter()
        n = fn(f)
        out.append((f, n, time.perf_counter() - began))
    return out


def slope(points: list[tuple[float, int, float]]) -> float:
    """Least-squares slope of log seconds against log size."""
    x, y = [math.log(p[1]) for p in points], [math.log(p[2]) for p in points]
    mx, my = sum(x) / len(x), sum(y) / len(y)
    return sum((a - mx) * (b - my) for a, b in zip(x, y)) / sum((a - mx) ** 2 for a in x)
