"""Both terms of the objective, expanded so that no dense residual is formed."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import SummaryGraph, TypedGraph


def gram(member: DataFrame) -> DataFrame:
    """H: (t, c, d, v) = sum over vertices of C(x, c) C(x, d)."""
    a = member.select("t", "x", "c", F.col("v").alias("a"))
    b = member.select("t", "x", F.col("c").alias("d"), F.col("v").alias("b"))
    return a.join(b, ["t", "x"]).groupBy("t", "c", "d").agg(F.sum(F.col("a") * F.col("b")).alias("v"))


def gather(g: TypedGraph, member: DataFrame) -> DataFrame:
    """T: (t, x, u, d, v) = sum over neighbours y of type u of w(x, y) C_u(y, d), from both ends of edges."""
    m = member.select(F.col("t").alias("u"), F.col("x").alias("y"), F.col("c").alias("d"), F.col("v").alias("m"))
    return g.incidence().join(m, ["u", "y"]).groupBy("t", "x", "u", "d").agg(F.sum(F.col("w") * F.col("m")).alias("v"))


def cluster_links(g: TypedGraph, member: DataFrame) -> DataFrame:
    """M: (t, c, u, d, w) = C_t' G C_u, each pair of types once."""
    m = member.select(F.col("t").alias("u"), F.col("x").alias("y"), F.col("c").alias("d"), F.col("v").alias("b"))
    half = g.edges.join(m, ["u", "y"]).groupBy("t", "x", "u", "d").agg(F.sum(F.col("w") * F.col("b")).alias("h"))
    a = member.select("t", "x", "c", F.col("v").alias("a"))
    return half.join(a, ["t", "x"]).groupBy("t", "c", "u", "d").agg(F.sum(F.col("a") * F.col("h")).alias("w"))


def links_of(g: TypedGraph, s: SummaryGraph) -> DataFrame:
    return cluster_links(g, s.member) if s.links is None else s.links


def grams_of(s: SummaryGraph) -> DataFrame:
    return gram(s.member) if s.grams is None else s.grams


def smoothed_links(superlinks: DataFrame, h: DataFrame) -> DataFrame:
    """H_t L H_u: (t, c, u, d, v)."""
    right = superlinks.join(h.select(F.col("t").alias("u"), F.col("c").alias("d"), F.col("d").alias("d2"), F.col("v").alias("hv")), ["u", "d"])
    q = right.groupBy("t", "c", "u", "d2").agg(F.sum(F.col("w") * F.col("hv")).alias("q"))
    left = q.join(h.select("t", "c", F.col("d").alias("c2"), F.col("v").alias("hv")), ["t", "c"])
    return left.groupBy("t", F.col("c2").alias("c"), "u", F.col("d2").alias("d")).agg(F.sum(F.col("q") * F.col("hv")).alias("v"))


def sim_term(g: TypedGraph, s: SummaryGraph, pair_counting: str = "unordered") -> DataFrame:
    """One row (j_sim): sum of D C^2 less sum of s C C over stored (both-way) similarities; twice that for ordered pairs."""
    sims = g.similarities()
    d = sims.groupBy("t", "x").agg(F.sum("s").alias("deg"))
    first = s.member.join(d, ["t", "x"]).agg(F.coalesce(F.sum(F.col("deg") * F.col("v") * F.col("v")), F.lit(0.0)).alias("a"))
    b = s.member.select("t", F.col("x").alias("y"), "c", F.col("v").alias("v2"))
    cross = sims.join(s.member, ["t", "x"]).join(b, ["t", "y", "c"]).agg(F.coalesce(F.sum(F.col("s") * F.col("v") * F.col("v2")), F.lit(0.0)).alias("b"))
    scale = 2.0 if pair_counting == "ordered" else 1.0
    return first.join(cross).select(((F.col("a") - F.col("b")) * scale).alias("j_sim"))


def link_term(g: TypedGraph, s: SummaryGraph) -> DataFrame:
    """One row (j_link): sum G^2 - 2 <M, L> + <H L H, L>."""
    on = ["t", "c", "u", "d"]
    flat = g.edges.agg(F.coalesce(F.sum(F.col("w") * F.col("w")), F.lit(0.0)).alias("a"))
    ml = links_of(g, s).withColumnRenamed("w", "m").join(s.superlinks, on).agg(F.coalesce(F.sum(F.col("m") * F.col("w")), F.lit(0.0)).alias("b"))
    hlh = smoothed_links(s.superlinks, grams_of(s)).join(s.superlinks, on).agg(F.coalesce(F.sum(F.col("v") * F.col("w")), F.lit(0.0)).alias("c"))
    return flat.join(ml).join(hlh).select((F.col("a") - 2 * F.col("b") + F.col("c")).alias("j_link"))


def joint(g: TypedGraph, s: SummaryGraph, lam: float = 1.0, pair_counting: str = "unordered") -> DataFrame:
    """One row (j_sim, j_link, j); lam weighs the similarity term (1 is the method's own value)."""
    return sim_term(g, s, pair_counting).join(link_term(g, s)).select("j_sim", "j_link", (lam * F.col("j_sim") + F.col("j_link")).alias("j"))
