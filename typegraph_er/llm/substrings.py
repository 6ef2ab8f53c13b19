"""Substring deduplication by locally consistent parsing in recompression rounds.

Each round pairs neighbouring symbols by a bit of their names: a symbol with bit 0 joins a
right neighbour with bit 1, and the pair is named by a hash of both, so that equal substrings
get equal symbols everywhere without a dictionary. What differs around a substring can shift
its parse by one symbol a round at either end, 1 + 2 + 4 + 8 words in four rounds; every
symbol boundary further inside is the same in all its occurrences. In each window the
boundary whose following words have the least hash is the window's anchor. Only windows
whose anchor occurs in several documents can repeat; those alone are then compared by the
hash of the whole window.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.scratch import cut
from .common import WordHashes, batch, mix, signed, table

ROUNDS = 4
MARGIN = (1 << ROUNDS) - 1
SPAN = 16
NONE = np.uint64(2**64 - 1)


def _pair(a: np.ndarray, b: np.ndarray, salt: int) -> np.ndarray:
    return mix(a * np.uint64(0x9E3779B97F4A7C15) ^ (b + np.uint64(salt * 0xD1B54A32D192ED03 & (1 << 64) - 1)))


def runs(h: np.ndarray, lengths: list[int]) -> dict[int, np.ndarray]:
    """Length -> hashes of all runs of so many words, for powers of two and then for the lengths given."""
    out, size = {1: h}, 1
    while 2 * size <= max(lengths):
        a = out[size]
        out[2 * size] = _pair(a[: len(a) - size], a[size:], size) if len(a) > size else h[:0]
        size *= 2
    for n in lengths:
        if n not in out:
            acc, at = None, 0
            for bit in reversed(range(n.bit_length())):
                if n >> bit & 1:
                    part = out[1 << bit][at : at + max(len(h) - n + 1, 0)]
                    acc = part if acc is None else _pair(acc, part, n + at)
                    at += 1 << bit
            out[n] = acc
    return out


def boundaries(h: np.ndarray) -> np.ndarray:
    """Start of every symbol after the rounds."""
    at, name = np.arange(len(h)), h
    for r in range(1, ROUNDS + 1):
        bit = mix(name + np.uint64(r * 0xA0761D6478BD642F & (1 << 64) - 1)) >> np.uint64(63)
        join = np.flatnonzero((bit[:-1] == 0) & (bit[1:] == 1))
        name = name.copy()
        name[join] = _pair(name[join], name[join + 1], 100 + r)
        keep = np.ones(len(name), bool)
        keep[join + 1] = False
        at, name = at[keep], name[keep]
    return at


def anchors(h: np.ndarray, window: int) -> tuple[np.ndarray, np.ndarray]:
    """(anchor, hash) of every window of so many words; window >= 2 * MARGIN + SPAN + 1."""
    n = len(h) - window + 1
    r = runs(h, [SPAN, window])
    rank = np.full(len(h), NONE)
    at = boundaries(h)
    at = at[at <= len(h) - SPAN]
    rank[at] = r[SPAN][at]
    width = window - 2 * MARGIN  # the boundaries that all occurrences share
    least, size = rank, 1
    while 2 * size <= width:
        least = np.minimum(least[: len(least) - size], least[size:])
        size *= 2
    least = np.minimum(least[MARGIN : MARGIN + n], least[MARGIN + width - size : MARGIN + width - size + n])
    return least, r[window]


FIRST = pa.schema([("doc_id", pa.int64()), ("n_words", pa.int64()), ("h1", pa.int64()), ("h2", pa.int64()), ("sha", pa.string()), ("anchors", pa.list_(pa.int64()))])


def _words(text: bytes | None) -> list[bytes]:
    return (text or b"").split()


def parsed(docs: DataFrame, window: int, text: str, key: str) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes = WordHashes()
        for b in batches:
            rows = []
            for k, t in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                w = _words(t)
                whole = b" ".join(w)
                sha = hashlib.sha256(whole).digest()
                found = anchors(hashes.of(w), window)[0] if len(w) >= window else np.empty(0, np.uint64)
                rows.append((k, len(w), int.from_bytes(sha[:8], "little", signed=True), int.from_bytes(sha[8:16], "little", signed=True), sha.hex(), signed(np.unique(found))))
            yield batch(FIRST, *(zip(*rows) if rows else [[]] * 6))

    return docs.select(F.col(key).alias("doc_id"), F.col(text).cast("binary").alias("t")).mapInArrow(run, "doc_id long, n_words long, h1 long, h2 long, sha string, anchors array<long>")


def windows(rows: DataFrame, window: int) -> DataFrame:
    """(hash, doc_id, at) of the windows of rows (doc_id, t, shared) whose anchor is one of shared."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes = WordHashes()
        for b in batches:
            for k, t, s in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2)):
                w = _words(t)
                if len(w) < window:
                    continue
                found, whole = anchors(hashes.of(w), window)
                at = np.flatnonzero(np.isin(found, s.values.to_numpy().view(np.uint64)))
                if len(at):
                    yield pa.RecordBatch.from_arrays([pa.array(signed(whole[at])), pa.array(np.full(len(at), k)), pa.array(at.astype(np.int32))], names=["hash", "doc_id", "at"])

    return rows.mapInArrow(run, "hash long, doc_id long, at int")


def _cover(at: np.ndarray, window: int, n: int) -> np.ndarray:
    """Which of n words some window that starts at one of `at` covers."""
    edge = np.zeros(n + 1, np.int64)
    np.add.at(edge, at, 1)
    np.add.at(edge, np.minimum(at + window, n), -1)
    return np.cumsum(edge[:-1]) > 0


def repeats(docs: DataFrame, window: int = 50, text: str = "text", key: str = "doc_id") -> tuple[DataFrame, DataFrame, DataFrame]:
    """(parsed, copies, repeated): copies (doc_id, h1, h2, n_words) of whole texts of smaller ids;
    repeated (doc_id, t, at): text and starts of the windows that also start in a smaller id."""
    if window < 2 * MARGIN + SPAN + 1:
        raise ValueError(f"window must be at least {2 * MARGIN + SPAN + 1}")
    first = cut(parsed(docs, window, text, key))
    long_ = first.where((F.col("n_words") >= window) & F.col("doc_id").isNotNull())
    classes = long_.groupBy("h1", "h2", "n_words").agg(F.min("doc_id").alias("id"), F.count(F.lit(1)).alias("many"))
    copies = cut(long_.join(classes.where("many > 1"), ["h1", "h2", "n_words"]).where("doc_id > id").select("doc_id").distinct())
    own = long_.join(copies, "doc_id", "left_anti").select("doc_id", F.explode("anchors").alias("anchor"))
    met = own.groupBy("anchor").agg(F.min("doc_id").alias("low"), F.max("doc_id").alias("high")).where("low < high").select("anchor")
    lists = cut(own.join(met, "anchor").groupBy("doc_id").agg(F.collect_set("anchor").alias("shared")))
    texts = docs.where(F.col(key).isNotNull()).select(F.col(key).alias("doc_id"), F.col(text).cast("binary").alias("t"))
    held = cut(texts.join(lists, "doc_id"))
    seen = cut(windows(held, window))
    low = seen.groupBy("hash").agg(F.min("doc_id").alias("low"), F.max("doc_id").alias("high")).where("low < high").select("hash", "low")
    late = seen.join(low, "hash").where("doc_id > low").groupBy("doc_id").agg(F.collect_set("at").alias("at"))
    return first, copies, held.select("doc_id", "t").join(late, "doc_id").dropDuplicates(["doc_id"])


def deduplicate(docs: DataFrame, window: int = 50, text: str = "text", key: str = "doc_id") -> DataFrame:
    """(doc_id, n_words, n_removed, kept_sha256), one row per row of docs.

    A word goes if a window of its document covers it whose words, in order, also start in a
    document with a smaller id. Null text has no words; texts shorter than a window lose
    none. Rows with a null id lose none and make none go. An id names one text: rows that
    repeat an id with its text get equal results.
    """
    first, copies, repeated = repeats(docs, window, text, key)
    found = cleaned(repeated, window).select("doc_id", "n_removed", "kept_sha256")
    out = first.select("doc_id", "n_words", "sha").join(found, "doc_id", "left")
    out = out.join(copies.withColumn("copy", F.lit(True)), "doc_id", "left")
    return out.select(
        "doc_id",
        "n_words",
        F.when(F.col("copy"), F.col("n_words")).otherwise(F.coalesce("n_removed", F.lit(0).cast("long"))).alias("n_removed"),
        F.when(F.col("copy"), F.sha2(F.lit(""), 256)).otherwise(F.coalesce("kept_sha256", "sha")).alias("kept_sha256"),
    )


def cleaned(repeated: DataFrame, window: int) -> DataFrame:
    """(doc_id, n_removed, kept_sha256, kept_text) of repeated rows."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = []
            for k, t, at in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2)):
                w = _words(t)
                gone = _cover(at.values.to_numpy().astype(np.int64), window, len(w))
                kept = b" ".join([x for x, g in zip(w, gone.tolist()) if not g])
                out.append((k, int(gone.sum()), hashlib.sha256(kept).hexdigest(), kept.decode()))
            schema = pa.schema([("doc_id", pa.int64()), ("n_removed", pa.int64()), ("kept_sha256", pa.string()), ("kept_text", pa.string())])
            yield batch(schema, *(zip(*out) if out else [[]] * 4))

    return repeated.select("doc_id", "t", "at").mapInArrow(run, "doc_id long, n_removed long, kept_sha256 string, kept_text string")


def op4_recompression(spark: SparkSession, sf_dir: str) -> DataFrame:
    return deduplicate(table(spark, sf_dir, "documents"))
