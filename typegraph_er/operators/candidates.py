"""Candidate pairs: blocking, and thinning of similarity lists."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..model import TypedGraph


def shared_tokens(tokens: DataFrame, max_df: int = 50, least: int = 1) -> DataFrame:
    """(x, y, common), x < y, of rows that share at least `least` tokens of document frequency up to max_df. tokens: (x, token), distinct."""
    df = tokens.groupBy("token").agg(F.count(F.lit(1)).alias("df")).where((F.col("df") <= max_df) & (F.col("df") > 1))
    t = tokens.join(df.select("token"), "token")
    return t.join(t.select("token", F.col("x").alias("y")), "token").where("x < y").groupBy("x", "y").agg(F.count(F.lit(1)).alias("common")).where(F.col("common") >= least)


def prefix(tokens: DataFrame, threshold: float) -> DataFrame:
    """(x, y), x < y: prefix filter for Jaccard >= threshold; no such pair is lost. tokens: (x, token), distinct."""
    df = tokens.groupBy("token").agg(F.count(F.lit(1)).alias("df"))
    w = W.partitionBy("x")
    t = tokens.join(df, "token").withColumn("n", F.count(F.lit(1)).over(w)).withColumn("r", F.row_number().over(w.orderBy("df", "token")))
    t = t.where(F.col("r") <= F.col("n") - F.ceil(F.col("n") * threshold - 1e-9) + 1).select("x", "token", "n")
    other = t.select(F.col("x").alias("y"), "token", F.col("n").alias("m"))
    fits = (F.col("x") < F.col("y")) & (F.least("n", "m") >= F.greatest("n", "m") * threshold - 1e-9)
    return t.join(other, "token").where(fits).select("x", "y").distinct()


def minhash(tokens: DataFrame, bands: int = 16, rows: int = 3) -> DataFrame:
    """(x, y), x < y, that agree in a band of min-hashes. tokens: (x, token)."""
    sig = tokens.groupBy("x").agg(*[F.min(F.xxhash64("token", F.lit(i))).alias(f"m{i}") for i in range(bands * rows)])
    keys = [F.struct(F.lit(b).alias("band"), F.xxhash64(*[f"m{b * rows + r}" for r in range(rows)]).alias("key")) for b in range(bands)]
    t = sig.select("x", F.inline(F.array(*keys)))
    return t.join(t.select(F.col("x").alias("y"), "band", "key"), ["band", "key"]).where("x < y").select("x", "y").distinct()


def deletions(labels: DataFrame, least: int = 4) -> DataFrame:
    """(x, y), x < y, of labels (x, label) that are equal once at most one character is left out of each.

    A label has one key more than characters, so keys grow with the labels' length and not
    with their number. Labels shorter than `least` are left out.
    """
    drop = F.expr("array_distinct(concat(array(label), transform(sequence(1, length(label)), i -> concat(substring(label, 1, i - 1), substring(label, i + 1)))))")
    t = labels.where(F.length("label") >= least).select("x", F.explode(drop).alias("key"))
    return t.join(t.select(F.col("x").alias("y"), "key"), "key").where("x < y").select("x", "y").distinct()


def price_band(df: DataFrame, width: float, key: str = "x", price: str = "price") -> DataFrame:
    """(x, y), x < y, whose prices differ by at most width: equality of buckets, neighbours included, then the exact test."""
    d = df.where(F.col(price).isNotNull()).select(F.col(key).alias("x"), F.col(price).alias("p"), F.floor(F.col(price) / width).alias("b"))
    other = d.select(F.col("x").alias("y"), F.col("p").alias("q"), F.explode(F.array(F.col("b") - 1, F.col("b"), F.col("b") + 1)).alias("b"))
    return d.join(other, "b").where((F.col("x") < F.col("y")) & (F.abs(F.col("p") - F.col("q")) <= width)).select("x", "y")


def all_pairs(df: DataFrame, key: str = "x", most: int = 20_000) -> DataFrame:
    """The full input mapping; refused beyond `most` rows. For checks of blocking only."""
    d = df.select(F.col(key).alias("x")).distinct()
    if d.limit(most + 1).count() > most:
        raise ValueError(f"more than {most} rows; use a blocker")
    return d.join(d.select(F.col("x").alias("y")), F.col("x") < F.col("y"))


def matrices(ids: pa.Array, vectors: pa.Array) -> dict[int, tuple[np.ndarray, np.ndarray]]:
    """{components: (ids, vectors as rows)} of the vectors that have a direction: no null or non-finite component, not all 0."""
    found, sizes = {}, pc.list_value_length(vectors)
    for n in filter(None, pc.unique(sizes.drop_null()).to_pylist()):
        own = pc.equal(sizes, n)
        v = vectors.filter(own).flatten().cast(pa.float64()).to_numpy(zero_copy_only=False).reshape(-1, n)
        good = np.isfinite(v).all(1) & (v != 0).any(1)
        if good.any():
            found[n] = ids.filter(own).to_numpy(zero_copy_only=False)[good], v[good]
    return found


def cosines(u: np.ndarray, v: np.ndarray) -> np.ndarray:
    """Cosines of the rows of u and v in [-1, 1], added up component by component, as other engines do."""
    dot, a, b = (np.zeros(len(u)) for _ in range(3))
    for i in range(u.shape[1]):
        dot += u[:, i] * v[:, i]
        a += u[:, i] * u[:, i]
        b += v[:, i] * v[:, i]
    return np.clip(dot / np.sqrt(a * b), -1.0, 1.0)


def _first(x: np.ndarray, y: np.ndarray, s: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The k rows of highest s of every x, ties to the smaller y."""
    order = np.lexsort((y, -s, x))
    x, y, s = x[order], y[order], s[order]
    starts = np.flatnonzero(np.r_[True, x[1:] != x[:-1]]) if len(x) else np.zeros(0, np.int64)
    keep = np.arange(len(x)) - np.repeat(starts, np.diff(np.r_[starts, len(x)])) < k
    return x[keep], y[keep], s[keep]


def _best(xs: np.ndarray, u: np.ndarray, ys: np.ndarray, v: np.ndarray, k: int, block: int) -> list[np.ndarray]:
    """(x, y, s): a matrix product finds what may be among the k best, which is then scored again, so that equal vectors tie."""
    out = [(np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0))]
    far = v / np.sqrt((v * v).sum(1))[:, None]
    for at in range(0, len(xs), block):
        q = u[at : at + block]
        s = (q / np.sqrt((q * q).sum(1))[:, None]) @ far.T
        s[xs[at : at + block, None] == ys[None, :]] = -2.0
        least = np.partition(s, -k, axis=1)[:, -k] if s.shape[1] > k else np.full(len(s), -1.5)
        i, j = np.nonzero(s >= np.maximum(least - 1e-9, -1.5)[:, None])
        exact = [cosines(q[i[p : p + 100_000]], v[j[p : p + 100_000]]) for p in range(0, len(i), 100_000)]
        out.append(_first(xs[at + i], ys[j], np.concatenate(exact) if exact else np.zeros(0), k))
    return [np.concatenate(c) for c in zip(*out)]


def nearest(queries: DataFrame, vectors: DataFrame, k: int, block: int = 500) -> DataFrame:
    """(x, y, s): the k vectors of highest cosine of every query, ties to the smaller id. queries: (x, u), vectors: (y, v).

    A stated, small set of queries, which goes to every task, against all vectors, in products of
    `block` queries. A query is not its own neighbour. Vectors without a direction have none.
    """
    asked = queries.select(F.col("x").cast("long").alias("x"), F.col("u").cast("array<double>").alias("u")).toArrow().combine_chunks()
    one = lambda c: c.combine_chunks() if c.num_chunks != 1 else c.chunk(0)
    sent = queries.sparkSession.sparkContext.broadcast(matrices(one(asked["x"]), one(asked["u"])))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        schema = pa.schema([("x", pa.int64()), ("y", pa.int64()), ("s", pa.float64())])
        left, best = sent.value, _first(np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0), k)
        for b in batches:
            right = matrices(b.column(0), b.column(1))
            for n in left.keys() & right.keys():
                best = _first(*(np.concatenate(c) for c in zip(best, _best(*left[n], *right[n], k, block))), k)
        yield pa.RecordBatch.from_arrays([pa.array(c) for c in best], schema=schema)

    top = vectors.select(F.col("y").cast("long").alias("y"), F.col("v").cast("array<double>").alias("v")).mapInArrow(run, "x long, y long, s double")
    return top.withColumn("r", F.row_number().over(W.partitionBy("x").orderBy(F.desc("s"), "y"))).where(F.col("r") <= k).select("x", "y", "s")


def sparsify(sims: DataFrame, top_n: int = 3, least: float = 0.0) -> DataFrame:
    """(x, y, s): each vertex's top_n similarities of at least `least`, then made symmetric. Ties go to the smaller id."""
    r = F.row_number().over(W.partitionBy("x").orderBy(F.desc("s"), "y"))
    top = sims.where(F.col("s") >= least).withColumn("r", r).where(F.col("r") <= top_n).select("x", "y", "s")
    return top.unionByName(top.select(F.col("y").alias("x"), F.col("x").alias("y"), "s")).groupBy("x", "y").agg(F.max("s").alias("s"))


def block(g: TypedGraph, t: str, key: Column) -> TypedGraph:
    """g with only those similarities of type t whose ends have equal block keys. key: expression over the label."""
    k = g.vertices.where(F.col("vtype") == t).select(F.col("vid").alias("x"), key.alias("k"))
    s = g.similarities()
    own = s.where(F.col("t") == t).join(k, "x").join(k.select(F.col("x").alias("y"), F.col("k").alias("k2")), "y").where("k = k2").select("t", "x", "y", "s")
    return TypedGraph(g.types, g.vertices, g.edges, s.where(F.col("t") != t).unionByName(own))
