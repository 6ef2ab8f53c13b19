"""Edge feeds: windows, sessions, running degrees and micro-batch solves."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..sources.ingest import props


def event_edges(events: DataFrame) -> DataFrame:
    """(event_id, ts, t, x, u, label): user to event type, and user to the number in props. ts becomes a TIMESTAMP, which watermarks need."""
    ts = F.col("ts").cast("timestamp")
    kinds = F.array(F.struct(F.lit("event_type").alias("u"), F.col("event_type").alias("label")), F.struct(F.lit("k").alias("u"), props(F.col("props")).alias("label")))
    return events.select("event_id", ts.alias("ts"), F.lit("user").alias("t"), F.col("user_id").alias("x"), F.inline(kinds)).where("label is not null")


def window_degrees(edges: DataFrame, size: str = "1 day", slide: str | None = None, delay: str = "1 hour") -> DataFrame:
    """(start, u, label, degree) by window; on a stream later rows than the delay are left out."""
    e = edges.withWatermark("ts", delay) if edges.isStreaming else edges
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return e.groupBy(w.alias("w"), "u", "label").agg(F.count(F.lit(1)).alias("degree")).select(F.col("w.start").alias("start"), "u", "label", "degree")


def sessions(events: DataFrame, gap: str = "6 hours", delay: str = "1 hour") -> DataFrame:
    """(x, start, events): a user's sessions."""
    e = events.withColumn("ts", F.col("ts").cast("timestamp"))
    e = e.withWatermark("ts", delay) if e.isStreaming else e
    return e.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("events")).select(F.col("user_id").alias("x"), F.col("w.start").alias("start"), "events")


def degrees(edges: DataFrame) -> DataFrame:
    """(label, degree): running degrees of a stream of edges, one row a changed label and batch. Repeated events count once."""

    def count(key, rows: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        n = (state.get[0] if state.exists else 0) + sum(len(r) for r in rows)
        state.update((n,))
        yield pd.DataFrame({"label": [key[0]], "degree": [n]})

    e = edges.withWatermark("ts", "1 hour").dropDuplicatesWithinWatermark(["event_id", "u"])
    return e.select("label").groupBy("label").applyInPandasWithState(count, "label string, degree long", "n long", "update", "NoTimeout")


def asof(left: DataFrame, right: DataFrame, by: str, ts: str, value: str) -> DataFrame:
    """left plus the last earlier-or-equal value of right for the same key, by one window over both."""
    a = left.withColumns({"__side": F.lit(1), value: F.lit(None).cast(right.schema[value].dataType)})
    b = right.select(by, ts, value).withColumn("__side", F.lit(0))
    w = W.partitionBy(by).orderBy(ts, "__side").rowsBetween(W.unboundedPreceding, 0)
    both = a.unionByName(b, allowMissingColumns=True).withColumn(value, F.last(value, ignorenulls=True).over(w))
    return both.where("__side = 1").drop("__side")


def resolve_each_batch(edges: DataFrame, solve: Callable[[DataFrame, int], None], checkpoint: str):
    """Run solve on every micro-batch of new edges; the caller keeps the last memberships as the next start."""
    return edges.writeStream.foreachBatch(solve).option("checkpointLocation", checkpoint).start()
