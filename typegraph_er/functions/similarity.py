"""Similarity measures in [0, 1]; null in, null out."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .text import grams


def _share(a: Column, b: Column, form: str) -> Column:
    common = F.size(F.array_intersect(a, b))
    if form == "dice":
        return F.when(a.isNotNull() & b.isNotNull(), F.when(F.size(a) + F.size(b) > 0, 2.0 * common / (F.size(a) + F.size(b))).otherwise(0.0))
    return F.when(a.isNotNull() & b.isNotNull(), F.when(F.size(a) + F.size(b) > 0, common / (F.size(a) + F.size(b) - common)).otherwise(0.0))


def qgram(a: Column, b: Column, q: int = 3, form: str = "dice") -> Column:
    return _share(grams(a, q), grams(b, q), form)


def jaccard(a: Column, b: Column) -> Column:
    """Of two arrays of words, as sets."""
    return _share(F.array_distinct(a), F.array_distinct(b), "jaccard")


def cosine(a: Column, b: Column) -> Column:
    """Of two word sets, each word once: common / sqrt(sizes)."""
    x, y = F.array_distinct(a), F.array_distinct(b)
    return F.when(x.isNotNull() & y.isNotNull(), F.when((F.size(x) > 0) & (F.size(y) > 0), F.size(F.array_intersect(x, y)) / F.sqrt(F.size(x) * F.size(y))).otherwise(0.0))


def cosine_pairs(tokens: DataFrame, pairs: DataFrame, idf: bool = True) -> DataFrame:
    """(x, y, s): cosine of term counts, weighted by inverse document frequency. tokens: (x, word), repeats count."""
    tf = tokens.groupBy("x", "word").agg(F.count(F.lit(1)).alias("tf"))
    if idf:
        n = tf.select("x").distinct().agg(F.count(F.lit(1)).alias("n"))
        df = tf.groupBy("word").agg(F.count(F.lit(1)).alias("df"))
        tf = tf.join(df, "word").join(F.broadcast(n)).select("x", "word", (F.col("tf") * F.log(1 + F.col("n") / F.col("df"))).alias("tf"))
    norm = tf.groupBy("x").agg(F.sqrt(F.sum(F.col("tf") * F.col("tf"))).alias("norm"))
    a = tf.join(norm, "x").select("x", "word", (F.col("tf") / F.col("norm")).alias("a"))
    b = a.select(F.col("x").alias("y"), "word", F.col("a").alias("b"))
    return pairs.select("x", "y").join(a, "x").join(b, ["y", "word"]).groupBy("x", "y").agg(F.sum(F.col("a") * F.col("b")).alias("s"))


def _jaro(a: str | bytes, b: str | bytes) -> float:
    if a == b:
        return 1.0
    n, m = len(a), len(b)
    if not n or not m:
        return 0.0
    a, b, n, m = b, a, m, n  # the second text leads, which settles ties as other engines do
    reach = max(max(n, m) // 2 - 1, 0)
    used, hits = [False] * m, []
    for i, c in enumerate(a):
        for j in range(max(0, i - reach), min(m, i + reach + 1)):
            if not used[j] and b[j] == c:
                used[j] = True
                hits.append(c)
                break
    k = len(hits)
    if not k:
        return 0.0
    moved = sum(x != y for x, y in zip(hits, (c for c, u in zip(b, used) if u))) // 2  # whole transpositions
    return (k / n + k / m + (k - moved) / k) / 3


def _jaros(a: pd.Series, b: pd.Series) -> pd.Series:
    return pd.Series([None if x is None or y is None else _jaro(x.encode(), y.encode()) for x, y in zip(a, b)], dtype="float64")


def jaro(a: Column, b: Column) -> Column:
    """On UTF-8 bytes, as other engines have it: a letter beyond ASCII counts as its bytes."""
    return F.pandas_udf(_jaros, "double")(a, b)


def _winkler(x: str, y: str) -> float:
    x, y = x.encode(), y.encode()
    s, p = _jaro(x, y), 0
    while p < min(4, len(x), len(y)) and x[p] == y[p]:
        p += 1
    return s + 0.1 * p * (1 - s) if s > 0.7 else s


def _jaro_winklers(a: pd.Series, b: pd.Series) -> pd.Series:
    return pd.Series([None if x is None or y is None else _winkler(x, y) for x, y in zip(a, b)], dtype="float64")


def _best_winklers(a: pd.Series, b: pd.Series) -> pd.Series:
    return pd.Series([None if x is None or y is None or not len(x) or not len(y) else max(_winkler(p, q) for p in x for q in y) for x, y in zip(a, b)], dtype="float64")


def jaro_winkler(a: Column, b: Column) -> Column:
    """Jaro, raised by 0.1 for each equal leading byte, four at most, where it exceeds 0.7."""
    return F.pandas_udf(_jaro_winklers, "double")(a, b)


def best_jaro_winkler(a: Column, b: Column) -> Column:
    """The highest Jaro-Winkler of any two values of two arrays."""
    return F.pandas_udf(_best_winklers, "double")(a, b)


def edit(a: Column, b: Column, least: float = 0.0) -> Column:
    """Normalised Levenshtein; results below `least` are 0."""
    size = F.greatest(F.length(a), F.length(b))
    s = F.when(size == 0, 1.0).otherwise(1.0 - F.levenshtein(a, b) / size)
    if least > 0:  # lengths alone rule most pairs out
        s = F.when(F.least(F.length(a), F.length(b)) < least * size, 0.0).otherwise(s)
    return F.when(a.isNotNull() & b.isNotNull(), F.when(s >= least, s).otherwise(0.0))


def _soft_matches(a: pd.Series, b: pd.Series, cut: float) -> pd.Series:
    def near(p: str, q: str) -> float:
        n, m = len(p), len(q)
        if abs(n - m) > (1 - cut) * max(n, m) + 1e-9:
            return 0.0
        row = list(range(m + 1))
        for i, c in enumerate(p, 1):
            last, row[0] = row[0], i
            for j, d in enumerate(q, 1):
                last, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, last + (c != d))
        return 1.0 - row[m] / max(n, m, 1)

    def one(x, y):
        if x is None or y is None:
            return None
        x, y = sorted(set(x)), sorted(set(y))
        partners = [[j for j, q in enumerate(y) if p == q or near(p, q) >= cut - 1e-12] for p in x]
        taken: dict[int, int] = {}

        def place(i: int, seen: set[int]) -> bool:
            for j in partners[i]:
                if j not in seen:
                    seen.add(j)
                    if j not in taken or place(taken[j], seen):
                        taken[j] = i
                        return True
            return False

        pairs = sum(place(i, set()) for i in range(len(x)))
        return pairs / max(len(x) + len(y) - pairs, 1)

    return pd.Series([one(x, y) for x, y in zip(a, b)], dtype="float64")


def soft_jaccard(a: Column, b: Column, cut: float = 0.85) -> Column:
    """Share of words that pair off one to one, of all words of both sides, a pair once.

    Two words may pair if their normalised Levenshtein reaches the cut; the most pairs count.
    """

    @F.pandas_udf("double")
    def scored(x: pd.Series, y: pd.Series) -> pd.Series:
        return _soft_matches(x, y, cut)

    return scored(a, b)


def numeric(a: Column, b: Column) -> Column:
    """1 - |a - b| / the larger of |a| and |b|; 1 if both are 0."""
    top = F.greatest(F.abs(a), F.abs(b))
    return F.when(a.isNotNull() & b.isNotNull(), F.when(top == 0, 1.0).otherwise(1.0 - F.abs(a - b) / top))


def vector_cosine(u: Column, v: Column) -> Column:
    dot = lambda p, q: F.aggregate(F.zip_with(p, q, lambda s, t: s.cast("double") * t.cast("double")), F.lit(0.0), lambda acc, e: acc + e)
    return dot(u, v) / F.sqrt(dot(u, u) * dot(v, v))


def combine(parts: list[tuple[DataFrame, float]], how: str = "sum") -> DataFrame:
    """One similarity table (t, x, y, s) from several weighted ones."""
    every = None
    for df, w in parts:
        df = df.select("t", "x", "y", (F.col("s") * w).alias("s"))
        every = df if every is None else every.unionByName(df)
    return every.groupBy("t", "x", "y").agg((F.sum if how == "sum" else F.max)("s").alias("s"))


def refine(sims: DataFrame, member: DataFrame, rate: float = 0.5) -> DataFrame:
    """Similarities moved towards current co-membership: (1 - rate) s + rate s <C(x), C(y)>."""
    a = member.select("t", "x", "c", F.col("v").alias("a"))
    b = member.select("t", F.col("x").alias("y"), "c", F.col("v").alias("b"))
    both = sims.select("t", "x", "y").join(a, ["t", "x"]).join(b, ["t", "y", "c"]).groupBy("t", "x", "y").agg(F.sum(F.col("a") * F.col("b")).alias("o"))
    return sims.join(both, ["t", "x", "y"], "left").select("t", "x", "y", (F.col("s") * ((1 - rate) + rate * F.coalesce("o", F.lit(0.0)))).alias("s"))
