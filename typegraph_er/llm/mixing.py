"""Mixing sources to target weights: capped water-filling, then seeded repetitions."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..operators.scratch import cut
from .common import table


def size_of(text: Column) -> Column:
    """Number of words; 0 for null."""
    return F.coalesce(F.regexp_count(text, F.lit("[^\\x20\\x09-\\x0D]+")), F.lit(0)).cast("long")


def fill(sources: DataFrame, total: float, max_rounds: int = 200) -> DataFrame:
    """sources (source, weight, cap) plus target: shares of total by weight, none above its cap.

    Each round gives what is left by weight to the open sources and closes those that reach
    their cap; only two sums and a count per round reach the driver, so any number of sources
    will do. If all close, what is left over goes to none.
    """
    s = cut(sources.withColumn("target", F.lit(None).cast("double")))
    for _ in range(max_rounds):
        closed, weight = s.agg(F.coalesce(F.sum("target"), F.lit(0.0)), F.coalesce(F.sum(F.when(F.col("target").isNull(), F.col("weight"))), F.lit(0))).first()
        if not weight:
            return s
        level = F.lit(max(total - closed, 0.0) / float(weight))
        over = F.col("target").isNull() & (F.col("weight") * level >= F.col("cap"))
        step = cut(s.withColumn("target", F.when(over, F.col("cap")).otherwise(F.col("target"))))
        if step.where("target is null").count() == s.where("target is null").count():
            return s.withColumn("target", F.coalesce("target", F.col("weight") * level))
        s = step
    raise RuntimeError("water-filling did not settle")


def draws(seed: int, key: str, source: str, text: str) -> Column:
    """A hash of the seed and the row: the order in which rows are taken for a part of a pass."""
    return F.expr(f"xxhash64({seed}, {key}, {source}, {text})")


def plan_mix(rows: DataFrame, weights: tuple[float, ...] = (3.0, 1.0, 2.0), budget: float = 1.5, epochs: float = 2.0) -> DataFrame:
    """One row a source: how many whole passes, and which rows once more.

    rows: (source, size, draw). Sources by code point, null last, get the weights in turn.
    Rows whose draw is below a threshold are taken once more; sums in bins of the draw find
    the bin in which the target is reached, and only that bin's rows are put in order. Then
    the rows that fit the gap are searched in the same way, from the first that did not fit on,
    until none fits. Rows are never cut, so a source ends within its smallest unused row (with
    the rows alike) of its target.
    """
    rows = rows.withColumn("bin", F.shiftrightunsigned("draw", 50).cast("int"))
    bins = cut(rows.groupBy("source", "bin").agg(F.sum("size").alias("words")))
    sums = cut(bins.groupBy("source").agg(F.sum("words").alias("source_size")))
    order = W.orderBy(F.col("source").asc_nulls_last())  # one row a source
    share = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), ((F.row_number().over(order) - 1) % len(weights) + 1).cast("int"))
    total = float(sums.agg(F.sum("source_size")).first()[0] or 0)
    plan = fill(sums.withColumn("weight", share).withColumn("cap", F.col("source_size") * F.lit(float(epochs))), budget * total)
    plan = plan.withColumn("passes", F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(F.lit(0)).cast("long"))
    plan = cut(plan.withColumn("rest", F.col("target") - F.col("passes") * F.col("source_size")).withColumnRenamed("source", "of"))
    same = F.col("source").eqNullSafe(F.col("of"))

    run = F.sum("words").over(W.partitionBy("source").orderBy("bin").rowsBetween(W.unboundedPreceding, 0))
    edge = bins.withColumn("upto", run).join(plan, same).where("upto > rest and upto - words <= rest")
    edge = edge.groupBy("of").agg(F.min("bin").alias("edge"), F.min_by(F.expr("rest - (upto - words)"), "bin").alias("gap"))
    plan = cut(plan.join(edge.withColumnRenamed("of", "of2"), F.col("of").eqNullSafe(F.col("of2")), "left").drop("of2"))

    near = rows.join(plan.select("of", "edge", "gap"), same & (F.col("bin") == F.col("edge"))).groupBy("of", "gap", "draw").agg(F.sum("size").alias("size"))
    near = near.withColumn("upto", F.sum("size").over(W.partitionBy("of").orderBy("draw").rowsBetween(W.unboundedPreceding, 0)))
    last = near.where("upto <= gap").groupBy("of").agg(F.max("upto").alias("used"), F.max("draw").alias("last"))
    plan = plan.join(last.withColumnRenamed("of", "of2"), F.col("of").eqNullSafe(F.col("of2")), "left").drop("of2")
    plan = plan.withColumn("gap", F.floor(F.col("gap") - F.coalesce("used", F.lit(0))).cast("long")).drop("used")
    plan = plan.withColumn("more", F.expr("cast(array() as array<struct<gap:bigint,after:bigint,last:bigint>>)")).withColumn("after", F.lit(-(1 << 63)).cast("long"))
    while True:
        plan = cut(plan)
        fits = rows.join(plan.where("gap >= 1").select("of", "edge", "last", "more", "gap", "after"), same).where("size > 0 and size <= gap and draw > after").where(~once_more())
        fits = fits.select("of", "draw", "size", "gap", "after", F.shiftright("draw", 50).cast("int").alias("part"))
        parts = cut(fits.groupBy("of", "part").agg(F.sum("size").alias("words"), F.max("draw").alias("end"), F.first("gap").alias("gap")))
        if parts.isEmpty():
            return plan.drop("after")
        parts = parts.withColumn("upto", F.sum("words").over(W.partitionBy("of").orderBy("part").rowsBetween(W.unboundedPreceding, 0)))
        parts = parts.groupBy("of").agg(F.min(F.when(F.col("upto") > F.col("gap"), F.struct("part", (F.col("upto") - F.col("words")).alias("before")))).alias("stop"), F.max("end").alias("end"), F.max("upto").alias("all"))
        parts = cut(parts.withColumnRenamed("of", "of2"))
        here = F.col("of").eqNullSafe(F.col("of2"))
        near = fits.join(parts, here).where("part = stop.part").groupBy("of", "draw").agg(F.sum("size").alias("size"), F.first("gap").alias("gap"), F.first("stop.before").alias("before"))
        near = near.withColumn("upto", F.col("before") + F.sum("size").over(W.partitionBy("of").orderBy("draw").rowsBetween(W.unboundedPreceding, 0)))
        near = near.groupBy("of").agg(F.min(F.when(F.col("upto") > F.col("gap"), F.col("draw"))).alias("over"), F.coalesce(F.max(F.when(F.col("upto") <= F.col("gap"), F.col("upto"))), F.first("before")).alias("used"))
        step = parts.join(near.withColumnRenamed("of", "of3"), F.col("of2").eqNullSafe(F.col("of3")), "left")
        step = step.select("of2", F.coalesce(F.col("over") - 1, F.col("end")).alias("until"), F.coalesce("over", "end").alias("next"), F.coalesce("used", "all").alias("used"))
        plan = plan.join(step, here, "left")
        plan = plan.withColumn("more", F.when(F.col("of2").isNull() & F.col("next").isNull(), F.col("more")).otherwise(F.concat("more", F.array(F.struct("gap", "after", F.col("until").alias("last"))))))
        plan = plan.withColumn("gap", F.col("gap") - F.coalesce("used", F.lit(0))).withColumn("after", F.coalesce("next", "after")).drop("of2", "until", "next", "used")


def once_more() -> Column:
    """Whether a row (bin, draw, size) is in its source's part of a pass."""
    return F.col("edge").isNotNull() & ((F.col("bin") < F.col("edge")) | ((F.col("bin") == F.col("edge")) & F.coalesce(F.col("draw") <= F.col("last"), F.lit(False))) | F.expr("size > 0 and exists(more, m -> size <= m.gap and draw > m.after and draw <= m.last)"))


def take(rows: DataFrame, plan: DataFrame) -> DataFrame:
    """rows (source, size, draw, ...) plus source_size, target, copies and taken."""
    plan = plan.select("of", "source_size", "target", "passes", "rest", "edge", "last", "more")
    if plan.count() <= 10_000:
        plan = F.broadcast(plan)
    out = rows.withColumn("bin", F.shiftrightunsigned("draw", 50).cast("int")).join(plan, F.col("source").eqNullSafe(F.col("of")))
    out = out.withColumn("copies", (F.col("passes") + F.when(once_more(), 1).otherwise(0)).cast("long")).withColumn("taken", F.col("copies") * F.col("size"))
    return out.drop("bin", "of", "passes", "rest", "edge", "last", "more")


def mixed_documents(docs: DataFrame, text: str = "text", source: str = "source", key: str = "doc_id", seed: int = 11, **kw) -> DataFrame:
    """The mix itself: each row of docs as often as it is taken, with docs' own columns.

    Rows without words weigh nothing and follow their source's passes. Rows alike in key,
    source and text are taken together. Empty table: empty result. Reruns agree.
    """
    names = docs.columns
    kinds = {"source": F.col(source), "size": size_of(F.col(text)), "draw": draws(seed, key, source, text)}
    plan = plan_mix(cut(docs.select(*[c.alias(n) for n, c in kinds.items()])), **kw)
    out = docs.select(F.struct(*names).alias("row"), *[c.alias(n) for n, c in kinds.items()])
    out = take(out, plan).where("copies > 0").withColumn("n", F.explode(F.sequence(F.lit(1), F.col("copies").cast("int"))))
    return out.select(*[F.col("row").getField(n).alias(n) for n in names])


def op2_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row per row of documents; null text has size 0."""
    docs = table(spark, sf_dir, "documents")
    rows = cut(docs.select("doc_id", "source", size_of(F.col("text")).alias("size"), draws(11, "doc_id", "source", "text").alias("draw")))
    return take(rows, plan_mix(rows)).select("doc_id", "size", "source_size", "target", "taken", "source")
