"""Search for weights and cuts on pairs that are scored once."""

from __future__ import annotations

import itertools
import random

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .evaluate import rates


def grid_quality(scored: DataFrame, truth: DataFrame, configs: list[dict[str, float]], columns: list[str]) -> DataFrame:
    """(w_<column>..., cut, tp, predicted, actual, p, r, f) of every configuration in one aggregate.

    A configuration weighs the columns and accepts weighted means above its cut; missing scores
    count 0. The configurations are the caller's list and so of bounded size.
    """
    spark = scored.sparkSession
    names = [f"w_{c}" for c in columns] + ["cut"]
    grid = spark.createDataFrame([tuple(float(c[n]) for n in names) for c in configs], ", ".join(f"{n} double" for n in names))
    hit = scored.join(truth.select("x", "y", F.lit(1).alias("hit")), ["x", "y"], "left")
    every = hit.crossJoin(F.broadcast(grid))
    total = sum((F.col(f"w_{c}") for c in columns), F.lit(0.0))
    score = sum((F.col(f"w_{c}") * F.coalesce(F.col(c), F.lit(0.0)) for c in columns), F.lit(0.0))
    ok = (total > 0) & (score > F.col("cut") * total)
    actual = truth.agg(F.count(F.lit(1)).alias("actual"))
    q = every.groupBy(*names).agg(F.count(F.when(ok, F.col("hit"))).alias("tp"), F.count(F.when(ok, 1)).alias("predicted")).join(F.broadcast(actual))
    return rates(q)


def steps(low: float, high: float, step: float) -> list[float]:
    n = int(round((high - low) / step))
    return [round(low + i * step, 6) for i in range(n + 1)]


def two_level_grid(scored: DataFrame, truth: DataFrame, columns: list[str], coarse: float = 0.2, fine: float = 0.01, reach: int = 5) -> tuple[dict, DataFrame]:
    """(best configuration, qualities of the finer level): a coarse grid over weights and the cut, then fine steps of both around the best."""
    names = [*(f"w_{c}" for c in columns), "cut"]
    base = [dict(zip(names, v)) for v in itertools.product(*[steps(0, 1, coarse)] * len(names)) if any(v[:-1])]
    best = grid_quality(scored, truth, base, columns).orderBy(F.desc("f"), *names).first().asDict()
    around = [sorted({max(0.0, round(best[n] + i * fine, 6)) for i in range(-reach, reach + 1)}) for n in names]
    near = [dict(zip(names, v)) for v in itertools.product(*around) if any(v[:-1])]
    q = grid_quality(scored, truth, near, columns)
    return q.orderBy(F.desc("f"), *names).first().asDict(), q


def evolve(scored: DataFrame, truth: DataFrame, columns: list[str], population: int = 16, generations: int = 5, seed: int = 3) -> dict:
    """The best configuration that a genetic search finds; every generation is one aggregate."""
    rng = random.Random(seed)
    names = [*(f"w_{c}" for c in columns), "cut"]
    people = [{n: round(rng.random(), 3) for n in names} for _ in range(population)]
    best: dict = {"f": -1.0}
    for _ in range(generations):
        ranked = [r.asDict() for r in grid_quality(scored, truth, people, columns).orderBy(F.desc("f"), *names).collect()]  # one row a configuration
        best = max(best, ranked[0], key=lambda r: r["f"])
        parents = ranked[: max(2, population // 4)]
        people = [{n: p[n] for n in names} for p in parents]
        while len(people) < population:
            a, b = rng.sample(parents, 2)
            people.append({n: round(min(1.0, max(0.0, rng.choice((a[n], b[n])) + rng.gauss(0, 0.1))), 3) for n in names})
    return best
