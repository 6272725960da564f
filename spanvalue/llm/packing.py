"""Token-id files: fixed-width bit packing with block offsets.

A *shard* is one binary value: a header, then per document its id, a null flag and the
offset of its first id, then the ids at the fewest bits that hold the vocabulary, in blocks
of 1,024 ids. Every block of ids starts at a byte offset that follows from its number
(``1024 * bits`` bits), so any document can be read without the others, and whole blocks
unpack in numpy at once.

Shards are rows of a Parquet table (first_key, part, seq, offset, n_docs, n_ids, shard),
because Spark's writers commit atomically on any store and survive lost executors. Documents
are dealt by ranges of their id and sorted, parts follow each other, and a shard knows how
many ids of its part precede it, so a document's global start needs the totals of parts only.

Integer ids are kept as 64-bit numbers, ids of other types as text and in the order of their
own type. Null ids come first, ties are ordered by text; a null text is an empty one and
holds its end id only; extra columns are ignored, whatever their names; an empty table gives
no shards.
"""

from __future__ import annotations

import struct
import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .bpe import CachedEncoder

MAGIC, HEAD, BLOCK = b"IDPK", struct.Struct("<4sIQQQ"), 1024
SHARD_IDS = 1 << 19
_ENCODERS: dict[str, CachedEncoder] = {}


def width(vocabulary_size: int) -> int:
    """Bits that hold every id below ``vocabulary_size``."""
    return max(1, int(vocabulary_size - 1).bit_length())


def pack_bits(ids: np.ndarray, bits: int) -> bytes:
    """Ids as a little-endian bit string of ``bits`` each, filled up to whole blocks."""
    filled = np.zeros(-(-len(ids) // BLOCK) * BLOCK, dtype="<u4")
    filled[: len(ids)] = ids
    if bits in (8, 16, 32):
        return filled.astype(f"<u{bits // 8}").tobytes()
    out = []
    for part in np.array_split(filled, max(1, len(filled) >> 16)) if len(filled) else []:
        plane = (part[:, None] >> np.arange(bits, dtype="<u4")) & 1
        out.append(plane.astype(np.uint8).reshape(-1))
    return np.packbits(np.concatenate(out), bitorder="little").tobytes() if out else b""


def unpack_bits(raw: memoryview, bits: int, start: int, count: int) -> np.ndarray:
    """Ids ``start .. start + count`` of a bit string; only their blocks are touched."""
    first, last = start // BLOCK, -(-(start + count) // BLOCK)
    part = raw[first * BLOCK * bits // 8 : last * BLOCK * bits // 8]
    if bits in (8, 16, 32):
        ids = np.frombuffer(part, dtype=f"<u{bits // 8}").astype("<u4")
    else:
        plane = np.unpackbits(np.frombuffer(part, dtype=np.uint8), bitorder="little").reshape(-1, bits)
        ids = (plane.astype("<u4") << np.arange(bits, dtype="<u4")).sum(axis=1, dtype="<u4")
    return ids[start - first * BLOCK : start - first * BLOCK + count]


def make_shard(doc_ids: list[int | str | None], lengths: list[int], ids: np.ndarray, bits: int) -> bytes:
    """A shard; text ids are stored end to end, their byte counts in place of numbers."""
    words = [d.encode() for d in doc_ids if isinstance(d, str)]
    names = np.array([0 if d is None else len(d.encode()) if isinstance(d, str) else d for d in doc_ids], dtype="<i8")
    nulls = np.array([d is None for d in doc_ids], dtype=np.uint8)
    starts = np.zeros(len(lengths) + 1, dtype="<u8")
    np.cumsum(lengths, out=starts[1:])
    raw = b"".join(words)
    # how many bytes of text ids there are, plus one; 0: the ids are numbers
    return HEAD.pack(MAGIC, bits, len(doc_ids), len(ids), len(raw) + 1 if words else 0) + names.tobytes() + nulls.tobytes() + starts.tobytes() + raw + pack_bits(ids, bits)


class Shard:
    """Random access to the documents of a packed shard."""

    def __init__(self, raw: bytes):
        magic, self.bits, self.n_docs, self.n_ids, texts = HEAD.unpack_from(raw)
        if magic != MAGIC:
            raise ValueError("not a shard of packed ids")
        at = HEAD.size
        numbers = np.frombuffer(raw, "<i8", self.n_docs, at)
        self.nulls = np.frombuffer(raw, np.uint8, self.n_docs, at := at + 8 * self.n_docs)
        self.starts = np.frombuffer(raw, "<u8", self.n_docs + 1, at := at + self.n_docs)
        at += 8 * (self.n_docs + 1)
        ends = np.cumsum(numbers) if texts else numbers
        self.doc_ids: list[int | str | None] = [
            None if null else raw[at + int(end) - n : at + int(end)].decode() if texts else n for n, end, null in zip(numbers.tolist(), ends.tolist(), self.nulls.tolist(), strict=True)
        ]
        self.ids = memoryview(raw)[at + max(0, texts - 1) :]

    def document(self, k: int) -> np.ndarray:
        start = int(self.starts[k])
        return unpack_bits(self.ids, self.bits, start, int(self.starts[k + 1]) - start)

    def all(self) -> np.ndarray:
        return unpack_bits(self.ids, self.bits, 0, self.n_ids)


def encoder(path: str) -> CachedEncoder:
    if path not in _ENCODERS:
        _ENCODERS[path] = CachedEncoder(path)
    return _ENCODERS[path]


def shards(docs: DataFrame, vocabulary: str, key: str = "doc_id", text: str = "text", end_id: int = 0) -> DataFrame:
    """The packed shards of ``docs`` in ascending order of the key."""
    spark = docs.sparkSession
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    kind = "long" if docs.schema[key].dataType.simpleString() in ("tinyint", "smallint", "int", "bigint") else "string"
    ordered = docs.select(F.col(f"`{key}`").alias("key"), F.coalesce(F.col(f"`{text}`"), F.lit("")).alias("text"))
    ordered = ordered.repartitionByRange(n, F.asc_nulls_first("key")).sortWithinPartitions(F.asc_nulls_first("key"), "text").select(F.col("key").cast(kind), "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        enc, part = encoder(vocabulary), TaskContext.get().partitionId()
        bits, end = width(max(enc.size, end_id + 1)), np.array([end_id], "<u4").tobytes()
        seq = offset = held = 0
        names: list[int | str | None] = []
        first = pa.int64() if kind == "long" else pa.string()
        lengths: list[int] = []
        raw: list[bytes] = []

        def shard() -> pa.RecordBatch:
            nonlocal seq, offset, held
            made = make_shard(names, lengths, np.frombuffer(b"".join(raw), "<u4"), bits)
            row = [[names[0]], [part], [seq], [offset], [len(names)], [held], [made]]
            seq, offset, held = seq + 1, offset + held, 0
            names.clear(), lengths.clear(), raw.clear()
            kinds = (first, pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.binary())
            return pa.RecordBatch.from_arrays([pa.array(v, k) for v, k in zip(row, kinds, strict=True)], ["first_key", "part", "seq", "offset", "n_docs", "n_ids", "shard"])

        for b in batches:
            for at in range(0, b.num_rows, 256):
                some = b.slice(at, 256)
                for name, ids in zip(some.column(0).to_pylist(), enc.encode(some.column(1).to_pylist()), strict=True):
                    names.append(name)
                    raw += (ids, end)
                    lengths.append(len(ids) // 4 + 1)
                    held += lengths[-1]
                    if held >= SHARD_IDS:
                        yield shard()
        if names:
            yield shard()

    return ordered.mapInArrow(run, f"first_key {kind}, part int, seq int, offset long, n_docs long, n_ids long, shard binary")


def write(docs: DataFrame, path: str, vocabulary: str, **options) -> str:
    """Write the packed table; returns its path."""
    shards(docs, vocabulary, **options).write.option("compression", "zstd").parquet(path)
    return path


def shared_path(spark: SparkSession, name: str) -> str:
    """A new path in the folder that driver and executors share."""
    from .common import shared_folder

    return f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"


def read(spark: SparkSession, path: str, key: str = "doc_id") -> DataFrame:
    """Per document, from the files: key, start, n_tokens, ids_crc32."""
    table = spark.read.parquet(path)
    totals = table.groupBy("part").agg(F.sum("n_ids").alias("n"))  # a row per part
    before = totals.select("part", (F.sum("n").over(Window.orderBy("part")) - F.col("n")).alias("before"))
    rows = table.join(F.broadcast(before), "part").select(F.col("before") + F.col("offset"), "shard")
    kind = table.schema["first_key"].dataType.simpleString()
    of_key = pa.int64() if kind == "bigint" else pa.string()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for base, raw in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                s = Shard(raw.as_py())
                ids = s.all()
                starts = s.starts.astype("int64")
                sums = [zlib.crc32(ids[i:j].tobytes()) for i, j in zip(starts[:-1].tolist(), starts[1:].tolist(), strict=True)]
                yield pa.RecordBatch.from_arrays(
                    [pa.array(s.doc_ids, of_key), pa.array(starts[:-1] + base), pa.array(np.diff(starts)), pa.array(sums, pa.int64())],
                    ["key", "start", "n_tokens", "ids_crc32"],
                )

    return rows.mapInArrow(run, f"key {kind}, start long, n_tokens long, ids_crc32 long").withColumnRenamed("key", key)


def round_trip(docs: DataFrame, vocabulary: str, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Write to the shared folder and read back."""
    spark = docs.sparkSession
    return read(spark, write(docs, shared_path(spark, "packed-ids"), vocabulary, key=key, text=text), key)
