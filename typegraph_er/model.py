"""Tables of a typed graph and of its summary, and the settings of a solve."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field, replace

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

VERTICES = "vtype string, vid long, label string"
EDGES = "t string, x long, u string, y long, w double"
SIMS = "t string, x long, y long, s double"
MEMBER = "t string, x long, c long, v double"
SUPERLINKS = "t string, c long, u string, d long, w double"


@dataclass(frozen=True)
class TypedGraph:
    """types in their declared order; edges once per pair of types, the earlier type first; sims both ways."""

    types: tuple[str, ...]
    vertices: DataFrame
    edges: DataFrame
    sims: DataFrame | None = None

    def pairs(self) -> list[tuple[str, str]]:
        return [(a, b) for i, a in enumerate(self.types) for b in self.types[i + 1 :]]

    def similarities(self) -> DataFrame:
        if self.sims is not None:
            return self.sims
        return self.vertices.sparkSession.createDataFrame([], SIMS)

    def with_similarity(self, t: str, sims: DataFrame) -> "TypedGraph":
        """Add similarities (x, y, s) of type t, given in one direction or both; negative ones are refused."""
        clean = sims.where("x <> y").select(F.lit(t).alias("t"), "x", "y", F.when(F.col("s") < 0, F.raise_error(F.lit("similarities must not be negative"))).otherwise(F.col("s").cast("double")).alias("s"))
        both = clean.unionByName(clean.select("t", F.col("y").alias("x"), F.col("x").alias("y"), "s")).groupBy("t", "x", "y").agg(F.max("s").alias("s")).where("s > 0")
        return replace(self, sims=both if self.sims is None else self.sims.unionByName(both))

    def incidence(self) -> DataFrame:
        """Edges seen from both ends: (t, x, u, y, w)."""
        return self.edges.unionByName(self.edges.select(F.col("u").alias("t"), F.col("y").alias("x"), F.col("t").alias("u"), F.col("x").alias("y"), "w"))


@dataclass(frozen=True)
class SummaryGraph:
    """links and grams, where known: C'GC and C'C of these memberships, so that no step makes them again."""

    member: DataFrame
    superlinks: DataFrame
    trace: tuple[dict, ...] = ()
    links: DataFrame | None = None
    grams: DataFrame | None = None


@dataclass(frozen=True)
class SolveConfig:
    """outer, inner: the most rounds, and sweeps a round; None for no limit, when a solve ends by itself: sweeps
    once memberships settle or the objective no longer falls by more than tol of itself, rounds once such a round removed nothing.
    """

    coupling: str = "all"
    pair_counting: str = "unordered"
    init: str = "support"
    normalize: str = "row"
    removal: str = "quantile"
    quantile: float = 0.1
    top_m: int = 10
    tie_tol: float = 1e-6
    strict: bool = False
    orphan_policy: str = "reseed"
    search_first: bool = True
    inner: int | None = 15
    outer: int | None = 12
    tol: float = 1e-4
    eps: float = 1e-12
    lam: float = 1.0

    @staticmethod
    def literal() -> "SolveConfig":
        """The text as printed; for tiny graphs only."""
        return SolveConfig(coupling="forward", init="dense", normalize="none", removal="min_ties", strict=True)


@dataclass(frozen=True)
class GraphSpec:
    """How a table becomes a typed graph: record key, and for each attribute type its column and whether it is split into words."""

    record: str
    key: str
    attributes: dict[str, tuple[str, bool]] = field(default_factory=dict)


def label_id(label: Column) -> Column:
    """A 60-bit id of a label, the same in every engine with MD5."""
    return F.conv(F.substring(F.md5(label), 1, 15), 16, 10).cast("long")


def pack(member: DataFrame) -> DataFrame:
    """One row a vertex: memberships as an array, largest first."""
    return member.groupBy("t", "x").agg(F.sort_array(F.collect_list(F.struct("v", "c")), asc=False).alias("cs"))


def unpack(packed: DataFrame) -> DataFrame:
    return packed.select("t", "x", F.inline("cs")).select("t", "x", "c", "v")


def user_similarity(fn: Callable[[pd.Series, pd.Series], pd.Series]) -> Callable[[Column, Column], Column]:
    """A user's similarity of two columns as an Arrow UDF."""

    @F.pandas_udf("double")
    def scored(a: pd.Series, b: pd.Series) -> pd.Series:
        return fn(a, b).astype("float64")

    return scored


def register(g: TypedGraph, s: SummaryGraph | None = None) -> list[str]:
    """Temp views of all tables, for spark.sql."""
    views = {"vertices": g.vertices, "edges": g.edges, "sims": g.similarities()}
    if s is not None:
        views |= {"member": s.member, "superlinks": s.superlinks}
    for name, df in views.items():
        df.createOrReplaceTempView(name)
    return sorted(views)
