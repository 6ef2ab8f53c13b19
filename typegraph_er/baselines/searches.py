"""Other ways to find the number of super nodes: merging, splitting, enumeration."""

from __future__ import annotations

import itertools

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..model import SolveConfig, SummaryGraph, TypedGraph
from ..operators.objective import joint
from ..operators.scratch import cut
from ..operators.solve import fixed_start, start_links, summarize_fixed


def hard(assigned: DataFrame) -> DataFrame:
    """Memberships of 1 from (t, x, entity)."""
    return assigned.select("t", "x", F.col("entity").alias("c"), F.lit(1.0).alias("v"))


def state(g: TypedGraph, assigned: DataFrame) -> SummaryGraph:
    m = cut(hard(assigned))
    return SummaryGraph(m, cut(start_links(g, m)))


def agglomerative(g: TypedGraph, rounds: int = 10, heap: bool = True) -> tuple[DataFrame, list[dict]]:
    """(assigned, trace). Each round merges the most similar pair of clusters of each type while the objective falls.

    heap: all pairs of mutual best partners merge in one round, as a heap would take them one after
    another; else the one best pair of each type.
    """
    assigned = cut(g.vertices.select(F.col("vtype").alias("t"), F.col("vid").alias("x"), F.col("vid").alias("entity")).distinct())
    last, trace = joint(g, state(g, assigned)).first().j, []
    for k in range(rounds):
        a = assigned.select("t", "x", F.col("entity").alias("c"))
        b = assigned.select("t", F.col("x").alias("y"), F.col("entity").alias("d"))
        near = g.similarities().join(a, ["t", "x"]).join(b, ["t", "y"]).where("c <> d").groupBy("t", "c", "d").agg(F.sum("s").alias("s"))
        near = cut(near)
        best = near.withColumn("r", F.row_number().over(W.partitionBy("t", "c").orderBy(F.desc("s"), F.least("c", "d"), F.greatest("c", "d")))).where("r = 1").select("t", "c", "d", "s")
        mutual = best.join(best.select("t", F.col("d").alias("c"), F.col("c").alias("d")), ["t", "c", "d"], "left_semi").where("c < d")
        if not heap:
            mutual = mutual.withColumn("r", F.row_number().over(W.partitionBy("t").orderBy(F.desc("s"), "c", "d"))).where("r = 1")
        mutual = cut(mutual.select("t", "c", "d"))
        n = mutual.count()
        if not n:
            break
        new = cut(assigned.join(mutual.select("t", F.col("d").alias("entity"), F.col("c").alias("e2")), ["t", "entity"], "left").select("t", "x", F.coalesce("e2", "entity").alias("entity")))
        j = joint(g, state(g, new)).first().j
        trace.append({"round": k, "examined": near.count(), "merged": n, "j": j})
        if j > last:
            break
        assigned, last = new, j
    return assigned, trace


def splitting(g: TypedGraph, rounds: int = 4) -> tuple[DataFrame, list[dict]]:
    """(assigned, trace). From one cluster a type: the largest cluster of each type is split around its two most linked vertices while the objective falls."""
    assigned = cut(g.vertices.select(F.col("vtype").alias("t"), F.col("vid").alias("x")).distinct().withColumn("entity", F.min("x").over(W.partitionBy("t"))))
    last, trace = joint(g, state(g, assigned)).first().j, []
    deg = cut(g.incidence().groupBy("t", "x").agg(F.sum("w").alias("deg")))
    for k in range(rounds):
        size = assigned.groupBy("t", "entity").agg(F.count(F.lit(1)).alias("n")).where("n > 1")
        top = size.groupBy("t").agg(F.max_by("entity", F.struct("n", -F.col("entity"))).alias("entity"))
        inside = assigned.join(top, ["t", "entity"])
        seeds = inside.join(deg, ["t", "x"]).withColumn("r", F.row_number().over(W.partitionBy("t").orderBy(F.desc("deg"), "x"))).where("r <= 2")
        seeds = cut(seeds.select("t", F.col("x").alias("seed"), "r"))
        if seeds.where("r = 2").isEmpty():
            break
        inc = g.incidence()
        common = inc.join(seeds.withColumnRenamed("seed", "x"), ["t", "x"]).select("t", "r", "u", "y")
        share = inc.join(common, ["t", "u", "y"]).groupBy("t", "x", "r").agg(F.count(F.lit(1)).alias("n"))
        pick = share.groupBy("t", "x").agg(F.max_by("r", F.struct("n", -F.col("r"))).alias("r")).where("r = 2").join(seeds.where("r = 2").select("t", "seed"), "t")
        new = cut(assigned.join(inside.select("t", "x").join(pick, ["t", "x"]).select("t", "x", "seed"), ["t", "x"], "left").select("t", "x", F.coalesce("seed", "entity").alias("entity")))
        j = joint(g, state(g, new)).first().j
        trace.append({"round": k, "j": j})
        if j > last:
            break
        assigned, last = new, j
    return assigned, trace


def enumerate_p(g: TypedGraph, grid: dict[str, list[int]], cfg: SolveConfig) -> list[dict]:
    """Objective of a fixed-size solve for every combination of numbers of super nodes. Tiny graphs only."""
    out = []
    for combo in itertools.product(*grid.values()):
        p = dict(zip(grid, combo))
        s = summarize_fixed(g, fixed_start(g, p, cfg), cfg)
        out.append({**p, "j": joint(g, s).first().j})
    return out
