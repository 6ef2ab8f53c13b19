"""MinHash near-duplicates: SuperMinHash signatures, banding, exact verification, grouping.

A document's set is of 64-bit hashes of its shingles. Documents with one set form a class,
so copies cost one row each. Classes meet in the bands of their signatures. A bucket is dealt
out in blocks that fit a task, and a task compares the full sets of its block; what it gives
back are the links that span its groups, never candidate pairs. The first bands compare each
block with itself and with the bucket's smallest class, which connects a large group of near
copies at a cost in proportion to it; only buckets that this leaves unconnected are then
compared block by block in all bands.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.components import components
from ..operators.scratch import cut
from .common import WordHashes, batch, mix, signed, table

PHI = np.uint64(0x9E3779B97F4A7C15)


def shingle_set(words: list[bytes], width: int, hashes: WordHashes) -> np.ndarray:
    """Sorted distinct hashes of the width-word shingles; fewer words make one shingle; none make none."""
    n = len(words)
    if not n:
        return np.empty(0, np.uint64)
    h = hashes.of(words)
    take = min(width, n)
    out = np.full(n - take + 1, take, np.uint64)
    for i in range(take):
        out = mix((out + PHI) * np.uint64(0xD6E8FEB86659FD93) ^ h[i : n - take + 1 + i])
    return np.unique(out)


def superminhash(sets: list[np.ndarray], slots: int, seed: int = 1) -> np.ndarray:
    """len(sets) x slots SuperMinHash values; a set without elements gets infinity.

    Every element puts its j-th smallest value, j plus a uniform draw, into the j-th slot of a
    random permutation of its own, for j = 0, 1, ...; a slot keeps its least value. A set is
    done at level j once none of its slots holds more than j: later levels cannot change it.
    All sets of a call advance level by level together.
    """
    out = np.full((len(sets), slots), np.inf)
    sizes = np.array([len(s) for s in sets])
    if not sizes.sum():
        return out
    flat = out.reshape(-1)
    item = np.concatenate(sets)
    owner = np.repeat(np.arange(len(sets)), sizes)
    perm, places, values = None, [], []  # swaps so far: where a value went and which; then whole permutations
    for j in range(slots):
        r = mix(item + np.uint64(int(PHI) * (2 * j + 1 + (seed << 10)) & (1 << 64) - 1))
        u = (r >> np.uint64(11)).astype(np.float64) * 2.0**-53
        k = j + ((mix(r ^ PHI) >> np.uint64(33)).astype(np.int64) * (slots - j) >> 31)
        if perm is None:
            slot, here = k, np.full(len(k), j)
            for at, value in zip(places, values):  # later swaps override earlier ones
                slot = np.where(at == k, value, slot)
                here = np.where(at == j, value, here)
        else:
            rows = np.arange(len(item))
            slot, here = perm[rows, k].astype(np.int64), None
            perm[rows, k] = perm[:, j]
        np.minimum.at(flat, owner * slots + slot, u + j)
        live = (out.max(axis=1) > j + 1)[owner]
        if not live.any():
            break
        if perm is None:
            places.append(k)
            values.append(here)
        if not live.all():
            item, owner = item[live], owner[live]
            places, values = [p[live] for p in places], [v[live] for v in values]
            perm = None if perm is None else perm[live]
        if perm is None and j == 11:
            perm = np.tile(np.arange(slots, dtype=np.uint16), (len(item), 1))
            rows = np.arange(len(item))
            for at, value in zip(places, values):
                perm[rows, at] = value
            places, values = [], []
    return out


SETS = pa.schema([("doc_id", pa.int64()), ("n_shingles", pa.int64()), ("h1", pa.int64()), ("h2", pa.int64()), ("bands", pa.list_(pa.int64()))])
#: A block of a bucket holds about so many shingles and classes.
BLOCK_SHINGLES, BLOCK_CLASSES = 1_000_000, 2048


def names(sets: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """(h1, h2): two hashes that name each set."""
    with np.errstate(over="ignore"):
        one = np.array([mix(s).sum(dtype=np.uint64) for s in sets], np.uint64)
        return one, np.array([mix(s ^ PHI).sum(dtype=np.uint64) for s in sets], np.uint64)


def signatures(docs: DataFrame, width: int, bands: int, rows: int, text: str, key: str, lower: bool = True) -> DataFrame:
    """(doc_id, n_shingles, h1, h2, bands): h1 and h2 name the set, bands its bucket in each band."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes = WordHashes()

        def flush(ids, sets):
            sig = superminhash(sets, bands * rows)
            with np.errstate(over="ignore"):
                bits = mix(np.where(np.isinf(sig), -1.0, sig).view(np.uint64))
                b = np.zeros((len(sets), bands), np.uint64)
                for i in range(rows):
                    b = mix(b * PHI + bits[:, i::rows][:, :bands])
                b = mix(b + np.arange(1, bands + 1, dtype=np.uint64) * PHI)
            h1, h2 = names(sets)
            n = [len(s) for s in sets]
            offsets = np.arange(0, bands * len(sets) + 1, bands, dtype=np.int32)
            lists = pa.ListArray.from_arrays(pa.array(offsets), pa.array(signed(b.reshape(-1))))
            return batch(SETS, ids, n, signed(h1), signed(h2), lists)

        for b in batches:
            ids, sets, held = [], [], 0
            for k, t in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                t = (t or b"").lower() if lower else (t or b"")  # bytes: only A-Z are lowered, only ASCII space parts words
                s = shingle_set(t.split(), width, hashes)
                ids.append(k)
                sets.append(s)
                held += len(s)
                if held > 200_000:
                    yield flush(ids, sets)
                    ids, sets, held = [], [], 0
            if ids:
                yield flush(ids, sets)

    return docs.select(F.col(key).alias("doc_id"), F.col(text).cast("binary").alias("t")).mapInArrow(run, "doc_id long, n_shingles long, h1 long, h2 long, bands array<long>")


def sets_of(docs: DataFrame, wanted: DataFrame, width: int, text: str, key: str, lower: bool = True) -> DataFrame:
    """(id, h1, shingles) of the classes in wanted (id, h1); rows of docs that repeat a class repeat it."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes = WordHashes()
        for b in batches:
            kept, sets = [], []
            for i, (t, want) in enumerate(zip(b.column(1).to_pylist(), b.column(2).to_pylist())):
                s = shingle_set(((t or b"").lower() if lower else (t or b"")).split(), width, hashes)
                if names([s])[0].view(np.int64)[0] == want:  # another text of the same id is another class
                    kept.append(i)
                    sets.append(s)
            offsets = np.concatenate([[0], np.cumsum([len(s) for s in sets], dtype=np.int64)]).astype(np.int32)
            flat = np.concatenate(sets) if sets else np.empty(0, np.uint64)
            at = pa.array(kept, pa.int64())
            yield pa.RecordBatch.from_arrays([b.column(0).take(at), b.column(2).take(at), pa.ListArray.from_arrays(pa.array(offsets), pa.array(signed(flat)))], names=["id", "h1", "shingles"])

    rows = docs.select(F.col(key).alias("id"), F.col(text).cast("binary").alias("t")).join(wanted, "id").select("id", "t", "h1")
    return rows.mapInArrow(run, "id long, h1 long, shingles array<long>")


def spanning(own: np.ndarray, i: int, j: int, ids: np.ndarray, component: np.ndarray, sets: list[np.ndarray], percent: int) -> tuple[list[int], list[int]]:
    """Links (a, b) that connect what a unit's full sets connect and components do not yet.

    Compared: members of block i with those of block j, all with all if i = j. Members of one
    component need no comparison, nor do sizes too far apart to reach the threshold.
    """
    n = np.array([len(s) for s in sets])
    a: list[int] = []
    b: list[int] = []
    if len(ids) == 2:
        if component[0] != component[1] and (i == j or own[0] != own[1]) and 100 * n.min() >= percent * n.max():
            both = len(np.intersect1d(sets[0], sets[1], assume_unique=True))
            if 100 * both >= percent * (n.sum() - both):
                return [int(ids[0])], [int(ids[1])]
        return a, b
    left, right = np.flatnonzero(own == i), np.flatnonzero(own == j)
    root = np.unique(component, return_inverse=True)[1]
    fits = lambda r, q: (root[q] != root[r]) & (100 * np.minimum(n[q], n[r]) >= percent * np.maximum(n[q], n[r]))
    if not any(fits(r, right).any() for r in left):
        return a, b
    shingles, inverse = np.unique(np.concatenate(sets), return_inverse=True)
    starts = np.concatenate([[0], np.cumsum(n)])
    mark = np.zeros(len(shingles), np.int32)
    for k, r in enumerate(left):
        rest = right[k + 1 :] if i == j else right
        near = rest[fits(r, rest)]
        if not len(near):
            continue
        mine = inverse[starts[r] : starts[r + 1]]
        mark[mine] = 1
        if 4 * len(near) > len(ids):
            both = np.add.reduceat(mark[inverse], starts[:-1])[near]
        else:
            both = np.array([mark[inverse[starts[q] : starts[q + 1]]].sum() for q in near])
        mark[mine] = 0
        hits = near[100 * both >= percent * (n[r] + n[near] - both)]
        if len(hits):
            roots, first = np.unique(root[hits], return_index=True)
            a += [int(ids[r])] * len(roots)
            b += ids[hits[first]].tolist()
            root[np.isin(root, roots)] = root[r]
    return a, b


def links(units: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """(a, b): spanning links of every unit. units: (bucket, i, j, own, id, h1, component); a class counts once a unit."""
    d = units.join(sets, ["id", "h1"]).select("bucket", "i", "j", "own", "id", "h1", "component", "shingles")
    parts = int(d.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    d = d.repartition(parts, "bucket", "i", "j").sortWithinPartitions("bucket", "i", "j", "id", "h1")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, rows, a, b = None, [], [], []

        def unit():
            if len(rows) > 1:
                own, ids, component = (np.array([r[k] for r in rows]) for k in (0, 1, 3))
                x, y = spanning(own, key[1], key[2], ids, component, [r[4] for r in rows], percent)
                a.extend(x)
                b.extend(y)

        for batch_ in batches:
            keys = list(zip(*(batch_.column(k).to_pylist() for k in range(3))))
            members = zip(*(batch_.column(k).to_pylist() for k in range(3, 7)))
            offsets, flat = batch_.column(7).offsets.to_numpy(), batch_.column(7).values.to_numpy().view(np.uint64)
            for r, (k, m) in enumerate(zip(keys, members)):
                if k != key:
                    unit()
                    key, rows = k, []
                if not rows or rows[-1][1:3] != m[1:3]:
                    rows.append((*m, flat[offsets[r] : offsets[r + 1]]))
            rows = [(*m[:4], m[4].copy()) for m in rows]  # the batch itself need not be kept
            if a:
                yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], names=["a", "b"])
                a, b = [], []
        unit()
        yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], names=["a", "b"])

    return d.mapInArrow(run, "a long, b long")


def band_count(percent: int, rows: int, miss: float = 1e-6) -> int:
    """Bands of so many rows that miss a pair at the threshold with at most this chance."""
    return math.ceil(math.log(miss) / math.log(1 - (percent / 100) ** rows))


def near_duplicates(docs: DataFrame, width: int = 5, percent: int = 80, rows: int = 6, early: int = 6, text: str = "text", key: str = "doc_id", lower: bool = True) -> DataFrame:
    """(doc_id, n_shingles, component_id, kept), one row per row of docs.

    Linked: documents whose sets have 100 * intersection >= percent * union. A component is
    named by its smallest id. Empty sets link with nothing. Rows that share an id count as
    one document, linked with themselves. A null id gets its copies' component, else null, and
    is not kept. A pair at the threshold is missed with a chance of 1e-6. More rows a band keep
    pairs well below the threshold apart, and need more bands. early: bands in which large
    buckets are first compared in proportion to their size. Empty table: empty result. Other
    columns of docs, whatever their names, play no part.
    """
    bands = band_count(percent, rows)
    sig = cut(signatures(docs, width, bands, rows, text, key, lower))
    classes = sig.where("n_shingles > 0 and doc_id is not null").groupBy("h1", "h2", "n_shingles").agg(F.min("doc_id").alias("id"), F.first("bands").alias("bands"))
    classes = cut(classes)
    # members: one small row per class and bucket that holds more than one class
    met = classes.select("id", "h1", F.col("n_shingles").alias("n"), F.posexplode("bands").alias("band", "bucket"))
    shared = met.groupBy("bucket").agg(F.count(F.lit(1)).alias("many"), F.sum("n").alias("weight"), F.min(F.struct("id", "h1")).alias("head")).where("many > 1")
    blocks = F.ceil(F.greatest(F.col("weight") / BLOCK_SHINGLES, F.col("many") / BLOCK_CLASSES)).cast("int")
    met = met.join(shared.select("bucket", blocks.alias("blocks"), "head"), "bucket")
    met = cut(met.withColumn("own", F.pmod(F.xxhash64("id", "h1"), "blocks").cast("int")).select("bucket", "band", "blocks", "own", "id", "h1", "head"))
    sets = cut(sets_of(docs, met.select("id", "h1").distinct(), width, text, key, lower))

    start = met.where(F.col("band") < early)
    heads = start.where("id = head.id and h1 = head.h1 and blocks > 1").withColumn("block", F.explode(F.expr("sequence(0, blocks - 1)"))).where("block <> own")
    units = start.select("bucket", F.col("own").alias("i"), F.col("own").alias("j"), "own", "id", "h1", F.col("id").alias("component"))
    units = units.unionByName(heads.select("bucket", F.col("block").alias("i"), F.col("block").alias("j"), F.col("block").alias("own"), "id", "h1", F.col("id").alias("component")))
    found = cut(links(units, sets, percent))
    groups = components(found)

    label = met.join(groups.select("id", "component"), "id", "left").withColumn("component", F.coalesce("component", "id")).where(~((F.col("band") < early) & (F.col("blocks") == 1)))
    label = cut(label.select("bucket", "blocks", "own", "id", "h1", "component"))
    apart = label.groupBy("bucket").agg(F.min("component").alias("low"), F.max("component").alias("high")).where("low < high").select("bucket")
    units = label.join(apart, "bucket").withColumn("other", F.explode(F.expr("sequence(0, blocks - 1)")))
    units = units.select("bucket", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), "own", "id", "h1", "component")
    more = cut(links(units, sets, percent))
    groups = components(found.unionByName(more))

    groups = classes.select("h1", "h2", "n_shingles", "id").join(groups, "id", "left").select("h1", "h2", "n_shingles", F.coalesce("component", "id").alias("component_id"))
    out = sig.select("doc_id", "n_shingles", "h1", "h2").join(groups, ["h1", "h2", "n_shingles"], "left")
    component = F.coalesce("component_id", "doc_id")
    return out.select("doc_id", "n_shingles", component.alias("component_id"), F.coalesce(F.col("doc_id") == component, F.lit(False)).alias("kept"))


def drop_near_duplicates(docs: DataFrame, text: str = "text", key: str = "doc_id", **kw) -> DataFrame:
    """The rows of docs that stay: one of each group, that with the smallest id. Null ids stay; so do rows that share a kept id."""
    gone = near_duplicates(docs, text=text, key=key, **kw).where(~F.col("kept") & F.col("doc_id").isNotNull()).select(F.col("doc_id").alias(key)).distinct()
    return docs.join(gone, key, "left_anti")


def op3_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Three words, similarity 0.85, one row per row of documents; null text is an empty set."""
    return near_duplicates(table(spark, sf_dir, "documents"), width=3, percent=85, rows=8)
