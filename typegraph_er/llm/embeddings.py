"""Embedding near-duplicates by randomised-rotation binary codes.

A unit vector is rotated at random, several times, and stored as its sign bits, with a
correction factor <code, vector> for each rotation and one byte a coordinate. From one
vector's bytes and another one's code follows an unbiased estimate of their inner product
whose error has a known bound. Slices of the code name the buckets in which vectors meet, as
codes alone; the full vectors are fetched only for those that have a partner whose bound
reaches the threshold, and decide.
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
from .common import mix, signed, table

#: Vectors in a block of a bucket, about, and rotations that estimates use, at most.
BLOCK, TURNS = 512, 4


def rotations(dim: int, count: int, seed: int = 7) -> np.ndarray:
    """count random orthonormal matrices, stacked: (count, dim, dim)."""
    rng = np.random.default_rng(seed)
    out = []
    for _ in range(count):
        q, r = np.linalg.qr(rng.standard_normal((dim, dim)))
        out.append(q * np.sign(np.diag(r)))
    return np.stack(out)


def estimate(x: np.ndarray, codes: np.ndarray, factors: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(estimates, standard errors) of inner products of unit rows x with the vectors behind the codes.

    codes: signs (+-1) of the rotated vectors, in x's rotated space. factors: <code, vector> / sqrt(dim).
    """
    dim = x.shape[1]
    est = (x @ codes.T) / math.sqrt(dim) / factors[None, :]
    error = np.sqrt(np.maximum(1 - factors**2, 0)) / factors / math.sqrt(max(dim - 1, 1))
    return est, np.broadcast_to(error[None, :], est.shape)


def bucket_plan(n: int, cosine: float, recall: float = 0.9995) -> tuple[int, int]:
    """(bits of a bucket, number of bands): some hundred vectors a bucket, and enough bands for the recall at the threshold."""
    bits = min(max(int(math.log2(max(n, 2) / 64)), 4), 26)
    agree = (1 - math.acos(min(max(cosine, -1.0), 1.0)) / math.pi) ** bits
    return bits, max(1, math.ceil(math.log(1 - recall) / math.log(1 - agree)))


class Coder:
    """Codes of unit vectors, the buckets that their bits name, and bounds of cosines from them."""

    def __init__(self, dim: int, bits: int, bands: int, seed: int):
        self.dim, self.bits, self.bands = dim, bits, bands
        self.turns = -(-bits * bands // dim)
        self.flat = rotations(dim, self.turns, seed).reshape(-1, dim)
        self.used = min(self.turns, TURNS)

    def encode(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """(packed signs, factors of the rotations used, bytes, scale of the bytes) of unit rows."""
        y = x @ self.flat.T
        code = np.packbits(y > 0, axis=1)
        factors = np.abs(y[:, : self.used * self.dim]).reshape(len(x), self.used, self.dim).sum(axis=2) / math.sqrt(self.dim)
        scale = np.maximum(np.abs(x).max(axis=1), 1e-300) / 127
        return code, np.maximum(factors, 1e-9).astype("<f4"), np.rint(x / scale[:, None]).astype(np.int8), scale

    def keys(self, code: np.ndarray) -> np.ndarray:
        """Bucket of each row in each band."""
        up = np.unpackbits(code, axis=1, count=self.bits * self.bands).reshape(len(code), self.bands, self.bits)
        powers = np.uint64(1) << np.arange(self.bits, dtype=np.uint64)
        return mix((up * powers).sum(axis=2, dtype=np.uint64) + (np.arange(self.bands, dtype=np.uint64)[None, :] << np.uint64(40)) + np.uint64(1 << 63))

    def upper(self, x: np.ndarray, slack: np.ndarray, code: np.ndarray, factors: np.ndarray, z: float) -> np.ndarray:
        """Upper bounds of the cosines of rows x, off by slack at most, with the vectors behind the codes."""
        signs = np.unpackbits(code, axis=1, count=self.used * self.dim).astype(np.float64) * 2 - 1
        est, var = 0.0, 0.0
        for r in range(self.used):
            at = slice(r * self.dim, (r + 1) * self.dim)
            e, error = estimate(x @ self.flat[at].T, signs[:, at], factors[:, r].astype(np.float64))
            est, var = est + e / self.used, var + (error / self.used) ** 2
        return est + z * np.sqrt(var) + slack[:, None] / factors.min(axis=1)[None, :]


def _pairs(own: np.ndarray, ids: np.ndarray, i: int, j: int, keys: np.ndarray, bucket: np.uint64, hits) -> tuple[np.ndarray, np.ndarray]:
    """Positions (p, q) of the pairs of blocks i and j that hits marks and that meet in no earlier band."""
    left, right = np.flatnonzero(own == i), np.flatnonzero(own == j)
    if not len(left) or not len(right):
        return left[:0], left[:0]
    maybe = hits(left, right)
    if i == j:
        maybe &= ids[left][:, None] < ids[right][None, :]
    p, q = np.nonzero(maybe)
    p, q = left[p], right[q]
    if not len(p):
        return p, q
    first = (keys[p] == keys[q]).argmax(axis=1)
    here = keys[p, first] == bucket
    return p[here], q[here]


def _by_unit(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, int, int, list[pa.ChunkedArray]]]:
    """(bucket, i, j, rows) of each unit of rows that come in the order of (bucket, i, j)."""
    held: pa.Table | None = None
    for b in batches:
        if not b.num_rows:
            continue
        now = pa.Table.from_batches([b])
        held = now if held is None else pa.concat_tables([held, now])
        key = np.stack([held.column(k).to_numpy() for k in range(3)], axis=1)
        starts = np.flatnonzero(np.r_[True, (key[1:] != key[:-1]).any(axis=1)])
        for s, e in zip(starts[:-1].tolist(), starts[1:].tolist()):
            if e - s > 1:
                yield *key[s].tolist(), held.slice(s, e - s)
        held = held.slice(int(starts[-1]))
    if held is not None and held.num_rows > 1:
        yield *(held.column(k)[0].as_py() for k in range(3)), held


def _matrix(column: pa.ChunkedArray, kind: str) -> np.ndarray:
    """Rows of equal length from a column of bytes."""
    return np.frombuffer(b"".join(column.to_pylist()), kind).reshape(len(column), -1)


def links(vectors: DataFrame, cosine: float, dim: int, n: int, seed: int = 7, z: float = 4.0) -> DataFrame:
    """Rows (a, b, n): b null: a has n more links (copies of the others counted); b set: a and b are connected.

    vectors: (id, x, copies), x unit vectors in double. A pair is counted in the first band
    in which it meets and nowhere else. Large buckets are dealt out in blocks of about BLOCK
    vectors, and every pair of blocks is one unit of work; pairs are never rows. Units are
    gone through twice: with codes, to find which vectors have a partner whose bound reaches
    the threshold, and with the full vectors of those.
    """
    bits, bands = bucket_plan(n, cosine)

    def coded(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = Coder(dim, bits, bands, seed)
        for b in batches:
            every = b.column(1).flatten().to_numpy().reshape(-1, dim)
            for at in range(0, len(every), 2048):
                x = every[at : at + 2048]
                code, factors, small, scale = coder.encode(x)
                keys = coder.keys(code)
                offsets = pa.array(np.arange(0, keys.size + 1, bands, dtype=np.int32))
                lists = pa.ListArray.from_arrays(offsets, pa.array(signed(keys.reshape(-1))))
                pack = lambda m: pa.array([r.tobytes() for r in m], pa.binary())
                yield pa.RecordBatch.from_arrays([b.column(0).slice(at, len(x)), pack(code), pack(factors), pack(small), pa.array(scale), lists], names=["id", "code", "factors", "small", "scale", "buckets"])

    codes = cut(vectors.select("id", "x").mapInArrow(coded, "id long, code binary, factors binary, small binary, scale double, buckets array<long>"))
    met = codes.select("id", F.explode("buckets").alias("bucket"))
    shared = met.groupBy("bucket").agg(F.count(F.lit(1)).alias("many")).where("many > 1")
    met = met.join(shared, "bucket")
    # block pairs (i, j), i <= j: a vector of block k is in all pairs that hold k
    blocks = F.ceil(F.col("many") / BLOCK).cast("int")
    own = F.pmod(F.xxhash64("id"), blocks).cast("int")
    other = F.explode(F.sequence(F.lit(0), blocks - 1)).alias("other")
    units = met.select("bucket", "id", own.alias("own"), other).select("bucket", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), "own", "id")
    parts = max(int(vectors.sparkSession.conf.get("spark.sql.shuffle.partitions")), 1)

    def dealt(rows: DataFrame) -> DataFrame:
        return rows.repartition(parts, "bucket", "i", "j").sortWithinPartitions("bucket", "i", "j", "id")

    def screen(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = Coder(dim, bits, bands, seed)
        for bucket, i, j, rows in _by_unit(batches):
            own, ids = rows.column("own").to_numpy(), rows.column("id").to_numpy()
            code, factors, scale = _matrix(rows.column("code"), np.uint8), _matrix(rows.column("factors"), "<f4"), rows.column("scale").to_numpy()
            x, slack = _matrix(rows.column("small"), np.int8) * scale[:, None], 0.5 * scale * math.sqrt(dim)
            p, q = _pairs(own, ids, i, j, coder.keys(code), np.int64(bucket).view(np.uint64), lambda l, r: coder.upper(x[l], slack[l], code[r], factors[r], z) >= cosine)
            if len(p):
                at = np.unique(np.concatenate([p, q]))
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(at), k)) for k in (bucket, i, j)] + [pa.array(own[at]), pa.array(ids[at])], names=["bucket", "i", "j", "own", "id"])

    near = cut(dealt(units.join(codes.drop("buckets"), "id").select("bucket", "i", "j", "own", "id", "code", "factors", "small", "scale")).mapInArrow(screen, "bucket long, i long, j long, own int, id long"))

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = Coder(dim, bits, bands, seed)
        for bucket, i, j, rows in _by_unit(batches):
            own, ids, copies = (rows.column(c).to_numpy() for c in ("own", "id", "copies"))
            x = rows.column("x").combine_chunks().flatten().to_numpy().reshape(-1, dim)
            code, factors = coder.encode(x)[:2]
            p, q = _pairs(own, ids, i, j, coder.keys(code), np.int64(bucket).view(np.uint64), lambda l, r: coder.upper(x[l], np.zeros(len(l)), code[r], factors[r], z) >= cosine)
            good = np.einsum("ij,ij->i", x[p], x[q]) >= cosine
            p, q = p[good], q[good]
            if not len(p):
                continue
            at, back = np.unique(np.concatenate([p, q]), return_inverse=True)
            more = np.bincount(back, weights=copies[np.concatenate([q, p])]).astype(np.int64)
            a, b, count = ids[at].tolist(), [None] * len(at), more.tolist()
            root = {}

            def find(v):
                while root.setdefault(v, v) != v:
                    root[v] = root[root[v]]
                    v = root[v]
                return v

            for s, t in zip(ids[p].tolist(), ids[q].tolist()):
                u, v = find(s), find(t)
                if u != v:
                    root[max(u, v)] = min(u, v)
                    a.append(s)
                    b.append(t)
                    count.append(0)
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in (a, b, count)], names=["a", "b", "n"])

    return dealt(near.join(vectors, "id").select("bucket", "i", "j", "own", "id", "copies", "x")).mapInArrow(compare, "a long, b long, n long")


def near_duplicates(vectors: DataFrame, cosine: float = 0.9, key: str = "vec_id", column: str = "embedding", seed: int = 7) -> DataFrame:
    """(vec_id, n_links, component_id, kept), one row per row of vectors.

    Links: pairs of other rows with cosine >= the threshold in double precision. Null, zero or
    non-finite vectors, and vectors with null components, link with nothing; so do vectors of
    unlike lengths. Rows with a null id link with nothing, belong to no component and aren't kept.
    Rows that repeat an id with their vector are copies like any other. A pair at the threshold
    is missed with a chance of 5e-4. Empty table: empty result. Other columns play no part.
    """
    v = F.col(column).cast("array<double>")
    good = F.exists(v, lambda c: c != 0) & ~F.exists(v, lambda c: c.isNull() | F.isnan(c) | (F.abs(c) == float("inf")))
    d = vectors.select(F.col(key).alias("vec_id"), F.when(F.coalesce(good, F.lit(False)) & F.col(key).isNotNull(), v).alias("v"))
    classes = cut(d.where("v is not null").groupBy("v").agg(F.min("vec_id").alias("id"), F.count(F.lit(1)).alias("copies")).withColumn("dim", F.size("v")))
    scaled = F.transform("v", lambda c: c / F.array_max(F.transform("v", lambda e: F.abs(e))))
    classes = classes.withColumn("s", scaled)
    norm = F.sqrt(F.aggregate("s", F.lit(0.0), lambda a, c: a + c * c))
    classes = cut(classes.withColumn("norm", norm).withColumn("x", F.transform("s", lambda c: c / F.col("norm"))).select("v", "id", "copies", "dim", "x"))
    sizes = classes.groupBy("dim").count().collect()  # one row for each length of a vector
    found = None
    for r in sizes:
        if r["count"] > 1:
            part = links(classes.where(F.col("dim") == r["dim"]).select("id", "x", "copies"), cosine, r["dim"], r["count"], seed)
            found = part if found is None else found.unionByName(part)
    if found is None:
        found = vectors.sparkSession.createDataFrame([], "a long, b long, n long")
    found = cut(found)
    counts = found.where("b is null").groupBy(F.col("a").alias("id")).agg(F.sum("n").alias("n"))
    groups = components(found.where("b is not null"))
    names = classes.join(groups, "id", "left").join(counts, "id", "left").select("v", "copies", F.coalesce("component", "id").alias("c"), F.coalesce("n", F.lit(0)).alias("n"))
    out = d.join(names, "v", "left")
    component = F.coalesce("c", "vec_id")
    return out.select("vec_id", F.coalesce(F.col("n") + F.col("copies") - 1, F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"), F.coalesce(F.col("vec_id") == component, F.lit(False)).alias("kept"))


def op1_embedding_codes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All rows of embeddings, cosine 0.9."""
    return near_duplicates(table(spark, sf_dir, "embeddings"))
