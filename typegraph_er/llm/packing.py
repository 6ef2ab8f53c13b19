"""Packing documents into fixed-length sequences by bounded-space online best-fit."""

from __future__ import annotations

import os
import re
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.scratch import cut
from .common import batch, table

PIECES = pa.schema([("doc_id", pa.int64()), ("piece", pa.int32()), ("start", pa.int64()), ("length", pa.int64()), ("ids_crc32", pa.int64())])
PIECES_SQL = "doc_id long, piece int, start long, length long, ids_crc32 long"


#: Chunks that need no Unicode normalisation and keep their length in lower case.
PLAIN = re.compile("[!-~\xa1-\u012f\u0131-\u024f]+")
#: Texts of such chunks whose lower case stays among these characters, and letters and numbers among them.
PLAIN_TEXT = re.compile("[ \t\n\r!-~\xa1-\u012f\u0131-\u017f]*")
LETTERS, NUMBERS = "A-Za-z\xaa\xb5\xba\xc0-\xd6\xd8-\xf6\xf8-\u017f", "0-9\xb2\xb3\xb9\xbc-\xbe"
PLAIN_SPLIT = re.compile(f"'(?:[stmd]|re|ve|ll)|[{LETTERS}]+|[{NUMBERS}]|[^\\s{LETTERS}{NUMBERS}]+")
#: The tokenizer's own split into words; fixed by its vocabulary file. PLAIN_SPLIT does the same on plain texts.
SPLIT = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+")


def byte_letters() -> dict[int, str]:
    """The printable character that stands for each byte in a byte-level vocabulary."""
    plain = [b for b in range(256) if 33 <= b <= 126 or 161 <= b <= 172 or b >= 174]
    rest = [b for b in range(256) if b not in plain]
    return {b: chr(b) for b in plain} | {b: chr(256 + i) for i, b in enumerate(rest)}


class Memory(dict):
    """A bounded memory in two generations: when the newer one is full it becomes the older one, so frequent keys stay."""

    def __init__(self, most: int):
        super().__init__()
        self.most, self.old = most, {}

    def __missing__(self, key):
        value = self.old.get(key)
        if value is None:
            value = self.make(key)
        if len(self) >= self.most:
            self.old = dict(self)
            self.clear()
        self[key] = value
        return value


class Words(Memory):
    """Lower-case word -> its ids as little-endian unsigned 32-bit bytes."""

    def __init__(self, model, most: int):
        super().__init__(most)
        self.model, self.letters = model, byte_letters()

    def make(self, word: str) -> bytes:
        spelled = word if word.isascii() else "".join(map(self.letters.__getitem__, word.encode()))
        return b"".join([t.id.to_bytes(4, "little") for t in self.model.tokenize(spelled)])


class Encoder(Memory):
    """Chunk of text between spaces -> its ids as bytes.

    The tokenizer drops white space before it looks for words, so a text's ids are its
    chunks' ids in order. A plain text is split here at once and looked up word by word; in
    any other text plain chunks are, and other chunks, and those that may hold a special token,
    go through the whole tokenizer.
    """

    def __init__(self, path: str, most: int = 150_000):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"  # the task's own core only
        from tokenizers import Tokenizer

        super().__init__(most)
        self.tokenizer = Tokenizer.from_file(path)
        self.words = Words(self.tokenizer.model, most)

    def make(self, chunk: str) -> bytes:
        if chunk.isalpha() and PLAIN.fullmatch(chunk):
            return self.words[chunk.lower()]
        if PLAIN.fullmatch(chunk) and "<|" not in chunk:
            return b"".join(map(self.words.__getitem__, SPLIT.findall(chunk.lower())))
        return np.array(self.tokenizer.encode(chunk, add_special_tokens=False).ids, dtype="<u4").tobytes()

    def ids(self, text: str, end: int) -> bytes:
        if PLAIN_TEXT.fullmatch(text) and "<|" not in text:
            return b"".join(map(self.words.__getitem__, PLAIN_SPLIT.findall(text.lower()))) + end.to_bytes(4, "little")
        chunks = text.replace("\n", " ").replace("\t", " ").replace("\r", " ").split(" ")
        return b"".join(map(self.__getitem__, chunks)) + end.to_bytes(4, "little")


_ENCODERS: dict[str, Encoder] = {}


def encoder(path: str) -> Encoder:
    """One encoder for each worker process: its memory outlives a task."""
    if path not in _ENCODERS:
        _ENCODERS[path] = Encoder(path)
    return _ENCODERS[path]


def default_tokenizer() -> str:
    from typegraph_er import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def pieces(docs: DataFrame, size: int = 4096, end: int = 1, tokenizer: str | None = None, text: str = "text", key: str = "doc_id") -> DataFrame:
    """Pieces of every document: ids, then the end id; only longer ones are cut, every size ids."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids_of = encoder(tokenizer or default_tokenizer()).ids
        for b in batches:
            rows = []
            for key_, text_ in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                ids = ids_of(text_ or "", end)
                n = len(ids) // 4
                rows += [(key_, i, s, min(size, n - s), zlib.crc32(ids[4 * s : 4 * (s + size)])) for i, s in enumerate(range(0, n, size))]
            yield batch(PIECES, *(zip(*rows) if rows else [[]] * 5))

    return docs.select(F.col(key).alias("doc_id"), F.col(text).alias("text")).mapInArrow(run, PIECES_SQL)


class OpenBins:
    """A fixed number of open bins; a bitset says which amounts of free space occur."""

    def __init__(self, size: int, most: int):
        self.size, self.most, self.count, self.free, self.by = size, most, 0, 0, {}

    def put(self, length: int, new) -> tuple:
        """(bin, free space it had); the closed bin is forgotten. new: makes a bin's name."""
        at = self.free >> length
        if at:
            space = (at & -at).bit_length() - 1 + length
            name = self.by[space].pop()
            self._left(space)
        else:
            if self.count == self.most:  # the fullest closes first
                space = (self.free & -self.free).bit_length() - 1
                self.by[space].pop()
                self._left(space)
            name, space = new(), self.size
        if space > length:
            self.by.setdefault(space - length, []).append(name)
            self.free |= 1 << (space - length)
            self.count += 1
        return name, space

    def _left(self, space: int) -> None:
        self.count -= 1
        if not self.by[space]:
            self.free ^= 1 << space


def _placed(size: int, most: int, level: int):
    """Rows with a length -> the same rows with bin (level, partition, number) and place."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        bins, made, part = OpenBins(size, most), 0, TaskContext.get().partitionId()

        def new() -> int:
            nonlocal made
            made += 1
            return level << 56 | part << 32 | made

        for b in batches:
            lengths = b.column(b.schema.get_field_index("length")).to_pylist()
            put = [bins.put(n, new) for n in lengths]
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array([p[0] for p in put], pa.int64()), pa.array([size - p[1] for p in put], pa.int64())], names=[*b.schema.names, "bin", "place"])

    return run


def pack(rows: DataFrame, size: int = 4096, open_bins: int = 512, group: int = 20_000) -> DataFrame:
    """rows (with length, 1 to size) plus sequence_id and offset.

    Every task packs its own rows. The bins that it leaves less than full are then items
    themselves, packed by the same method in tasks of about `group` bins, until one task
    holds what is left; bins stay whole, so offsets only shift.
    """
    kinds = ", ".join(f"{n} {t}" for n, t in rows.dtypes)
    out = cut(rows.mapInArrow(_placed(size, open_bins, 0), f"{kinds}, bin long, place long"))
    bins = cut(out.groupBy("bin").agg(F.sum("length").alias("length")))
    loose = bins.where(F.col("length") < size).withColumnsRenamed({"bin": "b0"})
    loose, many, level = loose.withColumn("at", F.lit(0).cast("long")).withColumn("now", F.col("b0")), None, 0
    while True:
        items = loose.groupBy("now").agg(F.sum("length").alias("length")) if many else loose.select("now", "length")
        left = items.where(F.col("length") < size)
        n = left.count()
        parts = max(1, -(-n // group))
        if n < 2 or (many and parts >= many):
            break
        level += 1
        again = left.repartition(parts, F.xxhash64("now")).sortWithinPartitions(F.desc("length"), "now").mapInArrow(_placed(size, open_bins, level), "now long, length long, bin long, place long")
        again = cut(again.select(F.col("now").alias("was"), "bin", "place"))
        loose = cut(loose.join(again, loose["now"] == again["was"], "left").select("b0", "length", F.expr("at + coalesce(place, 0)").alias("at"), F.coalesce("bin", "now").alias("now")))
        many = parts
        if parts == 1:
            break
    moved = loose.select("b0", "at", "now")
    return out.join(moved, out["bin"] == moved["b0"], "left").select(*rows.columns, F.coalesce("now", "bin").alias("sequence_id"), (F.col("place") + F.coalesce("at", F.lit(0))).alias("offset"))


def packed_pieces(docs: DataFrame, size: int = 4096, **kw) -> DataFrame:
    """Every piece of every row of docs and its place. Null text: the end id alone. Empty table: no rows."""
    return pack(cut(pieces(docs, size, **kw)), size)


def op5_pack_best_fit(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packed_pieces(table(spark, sf_dir, "documents"))
