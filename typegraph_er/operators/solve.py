"""Start state, the alternation of search and updates, and a solver for blocks that fit one task."""

from __future__ import annotations

from dataclasses import replace
from itertools import count

import pandas as pd
from pyspark.sql import Column, DataFrame, GroupedData
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..model import MEMBER, SolveConfig, SummaryGraph, TypedGraph
from .components import components
from .local import settled
from .objective import cluster_links, joint
from .scratch import cut
from .search import guarded_step
from .updates import discard, inner_loop, known, squares, update_links


#: Of a type after a round: super nodes left, and those that are some vertex's largest.
COUNTS = "round int, p long, found long"


def start_value(x: Column, c: Column) -> Column:
    """A number in [0.5, 1) from the ids alone."""
    return 0.5 + ((x % 97) * 31 + (c % 97) * 17 + 7) % 97 / 194.0


def init_state(g: TypedGraph, cfg: SolveConfig, largest_dense: int = 4_000_000) -> SummaryGraph:
    """As many super nodes as vertices. support: positive on a vertex's own and its similarity neighbours' super nodes."""
    v = g.vertices.select(F.col("vtype").alias("t"), F.col("vid").alias("x")).distinct()
    if cfg.init == "dense":
        n = v.groupBy("t").count().agg(F.sum(F.col("count") * F.col("count"))).first()[0] or 0
        if n > largest_dense:
            raise ValueError(f"a dense start needs {n} entries; use init='support'")
        m = v.join(v.select("t", F.col("x").alias("c")), "t")
    else:
        m = v.select("t", "x", F.col("x").alias("c")).unionByName(g.similarities().select("t", "x", F.col("y").alias("c"))).distinct()
    m = m.select("t", "x", "c", start_value(F.col("x"), F.col("c")).alias("v"))
    if cfg.normalize in ("row", "round"):
        m = normalised(m)
    m = cut(m, plain=True)
    return SummaryGraph(m, cut(start_links(g, m), plain=True))


def normalised(member: DataFrame) -> DataFrame:
    z = member.groupBy("t", "x").agg(F.sum("v").alias("z"))
    return member.join(z, ["t", "x"]).select("t", "x", "c", (F.col("v") / F.col("z")).alias("v"))


def start_links(g: TypedGraph, member: DataFrame) -> DataFrame:
    """Density of links between super nodes: C'GC over the product of their masses."""
    mass = member.groupBy("t", "c").agg(F.sum("v").alias("mass"))
    other = mass.select(F.col("t").alias("u"), F.col("c").alias("d"), F.col("mass").alias("mass2"))
    return cluster_links(g, member).join(mass, ["t", "c"]).join(other, ["u", "d"]).where("w > 0").select("t", "c", "u", "d", (F.col("w") / (F.col("mass") * F.col("mass2"))).alias("w"))


def member_counts(member: DataFrame, own: DataFrame) -> dict[str, tuple[int, int]]:
    """{type: (super nodes left, super nodes that some vertex belongs to most)} of the vertices own (t, x)."""
    m = member.join(own, ["t", "x"], "left_semi").groupBy("t", "x").agg(F.collect_set("c").alias("cs"), F.max_by("c", F.struct("v", -F.col("c"))).alias("top"))
    n = m.select("t", "top", F.explode("cs").alias("c")).groupBy("t").agg(F.countDistinct("c").alias("p"), F.countDistinct("top").alias("found"))
    return {r.t: (r.p, r.found) for r in n.collect()}  # one row a type


def summarize(g: TypedGraph, cfg: SolveConfig = SolveConfig(), own: DataFrame | None = None) -> SummaryGraph:
    """The whole method: search, then updates, until the objective settles. All state stays in tables. own: the trace gets counts of these vertices (t, x)."""
    s, trace, last = init_state(g, cfg), [], None
    for k in count() if cfg.outer is None else range(cfg.outer):
        removed, counts = 0, {}
        if k or cfg.search_first:
            new, removed = guarded_step(g, s, cfg)
            discard(s, new)
            s = new
        s = inner_loop(g, s, cfg, counts)
        if cfg.normalize == "round":
            new = known(g, SummaryGraph(cut(normalised(s.member)), s.superlinks))
            new = replace(new, superlinks=cut(update_links(g, new, cfg)))
            discard(s, new)
            s = new
        j = joint(g, s, cfg.lam, cfg.pair_counting).first()
        trace.append({"round": k, "removed": removed, "sweeps": counts.get("sweeps", 0), "j_sim": j.j_sim, "j_link": j.j_link, "j": j.j} | ({"counts": member_counts(s.member, own)} if own is not None else {}))
        if last is not None and not removed and (abs(last - j.j) <= cfg.tol * max(abs(last), 1e-300) or cfg.outer is None and settled(last, j.j, cfg.tol, squares(g))):
            break
        last = j.j
    return SummaryGraph(s.member, s.superlinks, tuple(trace), s.links, s.grams)


def summarize_fixed(g: TypedGraph, member: DataFrame, cfg: SolveConfig = SolveConfig()) -> SummaryGraph:
    """Updates alone, from given memberships: their super nodes are kept."""
    g = TypedGraph(g.types, cut(g.vertices, plain=True), cut(g.edges, plain=True), cut(g.similarities(), plain=True))
    member = cut(member, plain=True)
    return inner_loop(g, SummaryGraph(member, cut(start_links(g, member), plain=True)), cfg)


def fixed_start(g: TypedGraph, p: dict[str, int], cfg: SolveConfig = SolveConfig()) -> DataFrame:
    """Memberships over p[t] super nodes for each type, for summarize_fixed: dense in p, so p must be small."""
    v = g.vertices.select(F.col("vtype").alias("t"), F.col("vid").alias("x")).distinct()
    many = F.create_map(*[e for t, n in p.items() for e in (F.lit(t), F.lit(n))])
    m = v.withColumn("c", F.explode(F.sequence(F.lit(0).cast("long"), (many[F.col("t")] - 1).cast("long"))))
    m = m.select("t", "x", "c", start_value(F.col("x"), F.col("c")).alias("v"))
    return normalised(m) if cfg.normalize in ("row", "round") else m


def blocks(g: TypedGraph) -> DataFrame:
    """(t, x, block) of the vertices with similarities: parts that no similarity and no edge between such vertices joins.

    A vertex without similarities has one super node from the start and, with normalised rows,
    keeps it; a solve of one part with those neighbours given is the whole solve's, but for
    thresholds and convergence, which are then the part's own.
    """
    name = lambda t, x: F.xxhash64(t, x)  # noqa: E731  # parts that collide would only be solved together
    active = cut(g.similarities().select("t", "x").distinct())
    e = g.edges.join(active, ["t", "x"]).join(active.select(F.col("t").alias("u"), F.col("x").alias("y")), ["u", "y"])
    pairs = g.similarities().select(name("t", "x").alias("a"), name("t", "y").alias("b")).unionByName(e.select(name("t", "x").alias("a"), name("u", "y").alias("b")))
    found = components(pairs)
    return active.withColumn("id", name("t", "x")).join(found, "id").select("t", "x", F.col("component").alias("block"))


def block_rows(g: TypedGraph, parts: DataFrame) -> DataFrame:
    """(block, t, x, u, y, s): each block's edges, similarities and, with s = 0, its own vertices. parts: (t, x, block)."""
    end = parts.select(F.col("t").alias("u"), F.col("x").alias("y"), "block")
    e = g.edges.join(parts, ["t", "x"]).select("block", "t", "x", "u", "y", F.col("w").alias("s"))
    e = e.unionByName(g.edges.join(end, ["u", "y"]).select("block", "t", "x", "u", "y", F.col("w").alias("s"))).distinct()
    i = g.similarities().join(parts, ["t", "x"]).select("block", "t", "x", F.col("t").alias("u"), "y", "s")
    return e.unionByName(i).unionByName(parts.select("block", "t", "x", F.col("t").alias("u"), F.col("x").alias("y"), F.lit(0.0).alias("s")))


def block_local(g: TypedGraph, parts: DataFrame, cfg: SolveConfig = SolveConfig()) -> DataFrame:
    """(t, x, c, v) of the vertices of parts (t, x, block), one block a task with sparse arrays. A block must fit a task."""
    types = g.types

    def solve(pdf: pd.DataFrame) -> pd.DataFrame:
        from .local import solve_arrays

        own = pdf[(pdf.t == pdf.u) & (pdf.x == pdf.y)][["t", "x"]]
        return solve_arrays(pdf, types, cfg).merge(own, on=["t", "x"])[["t", "x", "c", "v"]]

    return by_block(g, parts).applyInPandas(solve, MEMBER)


def block_counted(g: TypedGraph, parts: DataFrame, cfg: SolveConfig = SolveConfig()) -> DataFrame:
    """block_local's rows with round -1, and from the same solves a row a block (in x), type and round: p super nodes left, found ones that are some vertex's largest."""
    types = g.types

    def solve(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        from .local import Block

        own = pdf[(pdf.t == pdf.u) & (pdf.x == pdf.y)][["t", "x"]]
        b = Block(pdf, types, cfg)
        trace = b.solve({t: d.x.to_numpy() for t, d in own.groupby("t")})
        rows = [(t, key[0], 0, 0.0, r["round"], *n) for r in trace for t, n in r["counts"].items()]
        member = b.frame().merge(own, on=["t", "x"])[["t", "x", "c", "v"]].assign(round=-1, p=0, found=0)
        return pd.concat([member, pd.DataFrame(rows, columns=member.columns)], ignore_index=True)

    return by_block(g, parts).applyInPandas(solve, f"{MEMBER}, {COUNTS}")


def by_block(g: TypedGraph, parts: DataFrame) -> GroupedData:
    """block_rows by block, spread over tasks by number: blocks of few rows may take long, so their bytes must not decide."""
    return block_rows(g, parts).repartition(4 * g.vertices.sparkSession.sparkContext.defaultParallelism, "block").groupBy("block")


def resolve(g: TypedGraph, cfg: SolveConfig = SolveConfig(), most: int = 1_000_000) -> DataFrame:
    """(t, x, c, v) of every vertex. Blocks of up to `most` rows are solved a task each, larger ones by the distributed method together."""
    return _resolved(g, cfg, most, False)[0]


def resolve_counted(g: TypedGraph, cfg: SolveConfig = SolveConfig(), most: int = 1_000_000) -> tuple[DataFrame, DataFrame]:
    """(resolve's rows, (round, t, p, found) of the whole graph after each round; a block that has ended stays as it is)."""
    return _resolved(g, cfg, most, True)


def _resolved(g: TypedGraph, cfg: SolveConfig, most: int, counted: bool) -> tuple[DataFrame, DataFrame | None]:
    g = TypedGraph(g.types, cut(g.vertices), cut(g.edges), cut(g.similarities()))
    parts = cut(blocks(g))
    sizes = cut(block_rows(g, parts).groupBy("block").agg(F.count(F.lit(1)).alias("n")))
    small = cut((block_counted if counted else block_local)(g, parts.join(sizes.where(F.col("n") <= most), "block").select("t", "x", "block"), cfg))
    out, rounds = small, None
    if counted:
        out, rounds = small.where("round < 0").select("t", "x", "c", "v"), small.where("round >= 0").select("t", F.col("x").alias("block"), "round", "p", "found")
    large = parts.join(sizes.where(F.col("n") > most), "block").select("t", "x", "block")
    if not sizes.where(F.col("n") > most).isEmpty():
        inside = cut(large)
        rows = block_rows(g, inside)
        e = rows.where("t <> u").select("t", "x", "u", "y", F.col("s").alias("w"))
        v = e.select("t", "x").unionByName(e.select(F.col("u").alias("t"), F.col("y").alias("x"))).unionByName(inside.select("t", "x")).distinct()
        part = TypedGraph(g.types, v.select(F.col("t").alias("vtype"), F.col("x").alias("vid"), F.lit("").alias("label")), e, g.similarities().join(inside, ["t", "x"], "left_semi"))
        s = summarize(TypedGraph(part.types, cut(part.vertices), cut(part.edges), cut(part.similarities())), cfg, inside.select("t", "x") if counted else None)
        found = s.member
        if counted:  # solved together, so counted as one block
            rows = [(t, -1, r["round"], *n) for r in s.trace for t, n in r["counts"].items()]
            rounds = rounds.unionByName(g.vertices.sparkSession.createDataFrame(rows, "t string, block long, round int, p long, found long"))
        out = out.unionByName(found.join(inside, ["t", "x"], "left_semi").select("t", "x", "c", "v"))
    alone = g.vertices.select(F.col("vtype").alias("t"), F.col("vid").alias("x")).distinct().join(parts, ["t", "x"], "left_anti")
    out = out.unionByName(alone.select("t", "x", F.col("x").alias("c"), F.lit(1.0).alias("v")))
    return out, _by_round(rounds, alone) if counted else None


def _by_round(rounds: DataFrame, alone: DataFrame) -> DataFrame:
    """(round, t, p, found) summed over blocks (t, block, round, p, found), each with its last counts once it has ended, and vertices alone, one super node each."""
    w = W.partitionBy("t", "block").orderBy("round")
    n = F.count(F.lit(1))
    step = rounds.select("t", "round", *[(F.col(c) - F.coalesce(F.lag(c).over(w), F.lit(0))).alias(c) for c in ("p", "found")])
    step = step.unionByName(alone.groupBy("t").agg(F.lit(0).alias("round"), n.alias("p"), n.alias("found")))
    step = cut(step.groupBy("t", "round").agg(F.sum("p").alias("p"), F.sum("found").alias("found")))
    grid = step.select("round").distinct().crossJoin(step.select("t").distinct())  # rounds by types
    so_far = W.partitionBy("t").orderBy("round").rowsBetween(W.unboundedPreceding, 0)  # one row a round
    total = lambda c: F.coalesce(F.sum(c).over(so_far), F.lit(0)).cast("long").alias(c)
    return grid.join(step, ["t", "round"], "left").select("round", "t", total("p"), total("found"))


def whole(g: TypedGraph) -> DataFrame:
    """All vertices as one block, for block_local on graphs known to fit a task."""
    return g.vertices.select(F.col("vtype").alias("t"), F.col("vid").alias("x")).distinct().withColumn("block", F.lit(0).cast("long"))


def ablations(cfg: SolveConfig) -> dict[str, SolveConfig]:
    return {"default": cfg, "forward": replace(cfg, coupling="forward"), "ordered": replace(cfg, pair_counting="ordered"), "no_norm": replace(cfg, normalize="none"), "half_sim": replace(cfg, lam=0.5)}
