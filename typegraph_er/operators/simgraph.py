"""Same-type similarity from common neighbours."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import TypedGraph

#: Weights are whole multiples of 1 / GRID, so that a sum below 2**53 / GRID is the same in any order and equal sums tie.
GRID = float(1 << 40)


def degrees(g: TypedGraph) -> DataFrame:
    """(t, x, d, n): weighted degree and number of neighbours over all types."""
    return g.incidence().groupBy("t", "x").agg(F.sum("w").alias("d"), F.count(F.lit(1)).alias("n"))


def _paths(g: TypedGraph, t: str, max_degree: int | None) -> DataFrame:
    """(u, z, x, d): neighbours x of type t of each vertex z; hubs with more than max_degree neighbours of type t drop out."""
    inc = g.incidence().where(F.col("u") == t).select(F.col("t").alias("u"), F.col("x").alias("z"), F.col("y").alias("x"))
    d = degrees(g).select(F.col("t").alias("u"), F.col("x").alias("z"), "d", "n")
    if max_degree is not None:
        d = d.where(F.col("n") <= max_degree)
    return inc.join(d.hint("merge"), ["u", "z"])  # as many rows as vertices, not to be broadcast


def weighted_common_neighbours(g: TypedGraph, t: str, max_degree: int | None = 200, smooth: bool = False) -> DataFrame:
    """(x, y, s) both ways: sum of 1 / ln d(z) over common neighbours z; z of degree 1 or less adds nothing.

    smooth: ln(1 + d). max_degree bounds a vertex's pairs; None keeps every hub. Weights are
    rounded to GRID: pairs of the same neighbours' degrees have the same s in any run.
    """
    p = _paths(g, t, max_degree)
    p = p if smooth else p.where("d > 1")
    weight = 1.0 / F.log(1 + F.col("d")) if smooth else 1.0 / F.log("d")
    weight = F.rint(weight * GRID) / GRID
    other = p.select("u", "z", F.col("x").alias("y"))
    return p.join(other, ["u", "z"]).where("x <> y").groupBy("x", "y").agg(F.sum(weight).alias("s"))


def common_neighbour_count(g: TypedGraph, t: str, max_degree: int | None = 200) -> DataFrame:
    p = _paths(g, t, max_degree)
    other = p.select("u", "z", F.col("x").alias("y"))
    return p.join(other, ["u", "z"]).where("x <> y").groupBy("x", "y").agg(F.count(F.lit(1)).cast("double").alias("s"))


def capped_share(g: TypedGraph, t: str, max_degree: int) -> DataFrame:
    """(hubs, lost): vertices beyond the cap, and the most that they could add to one pair."""
    d = degrees(g).where((F.col("t") != t) & (F.col("n") > max_degree) & (F.col("d") > 1))
    return d.agg(F.count(F.lit(1)).alias("hubs"), F.coalesce(F.sum(1.0 / F.log("d")), F.lit(0.0)).alias("lost"))
