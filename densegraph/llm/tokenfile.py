"""Files of token ids in patched frame-of-reference blocks.

A *segment* holds the ids of some whole documents in a row. Its ids are cut into blocks of ``BLOCK``. A block
keeps its minimum and the differences from it, packed at the width that fits ``percentile`` of them; of the
others, the low bits are packed too, and place and high bits stand in the block's exception list. An index
holds where each block and its exceptions start, so one block can be read alone.

Segments are rows of a Parquet table, written by Spark into any store that it can write, in ascending order of
document: shards (one for each range of ids), and in a shard segments by ``seq``.

Bytes of a segment, all little-endian: magic ``PFB1``; number of ids u64; block length u32; number of blocks
u32; for each block its minimum u32, its width u8, its first byte u64 and its first exception u64; the packed
bits, least significant first; for each exception its place u32 and its high bits u32.
"""

from __future__ import annotations

import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import encode, scratch

BLOCK = 256
SEGMENT = 1 << 14
MAGIC = b"PFB1"
_HEAD = struct.Struct("<4sQII")


def pack(ids: np.ndarray, block: int = BLOCK, percentile: float = 90.0) -> bytes:
    """A segment of these ids."""
    n = len(ids)
    count = -(-n // block)
    rows = np.full(count * block, 0, np.uint32)
    rows[:n] = ids
    if n < count * block:
        rows[n:] = rows[n - 1]
    rows = rows.reshape(count, block)
    least = rows.min(axis=1) if count else np.zeros(0, np.uint32)
    rest = rows - least[:, None]
    rank = min(block - 1, max(0, int(np.ceil(percentile / 100 * block)) - 1))
    fits = np.partition(rest, rank, axis=1)[:, rank] if count else least
    width = np.array([int(x).bit_length() for x in fits], np.uint8)
    size = -(-width.astype(np.int64) * block // 8)
    start = np.concatenate(([0], np.cumsum(size)))
    bits = np.zeros(int(start[-1]), np.uint8)
    for w in np.unique(width[width > 0]):
        own = np.flatnonzero(width == w)
        each = np.unpackbits(rest[own].astype("<u4").view(np.uint8).reshape(len(own), block, 4), axis=2, count=int(w), bitorder="little")
        packed = np.packbits(each.reshape(len(own), -1), axis=1, bitorder="little")
        bits[start[own][:, None] + np.arange(packed.shape[1])] = packed
    high = (rest.astype(np.uint64) >> width.astype(np.uint64)[:, None]).astype(np.uint32)
    b, place = np.nonzero(high)
    firsts = np.searchsorted(b, np.arange(count + 1))
    return b"".join([_HEAD.pack(MAGIC, n, block, count), least.astype("<u4").tobytes(), width.tobytes(), start.astype("<u8").tobytes(), firsts.astype("<u8").tobytes(), bits.tobytes(), place.astype("<u4").tobytes(), high[b, place].astype("<u4").tobytes()])


class Segment:
    """A segment's blocks, by its index."""

    def __init__(self, data: bytes):
        magic, self.n, self.block, self.count = _HEAD.unpack_from(data)
        if magic != MAGIC:
            raise ValueError("not a segment of patched frame-of-reference blocks")
        at, parts = _HEAD.size, []
        for kind, n in (("<u4", self.count), ("u1", self.count), ("<u8", self.count + 1), ("<u8", self.count + 1)):
            parts.append(np.frombuffer(data, kind, n, at))
            at += parts[-1].nbytes
        self.least, self.width = parts[:2]
        self.start, self.firsts = (x.astype(np.int64) for x in parts[2:])
        self.bits = np.frombuffer(data, np.uint8, int(self.start[-1]), at)
        at += len(self.bits)
        self.place = np.frombuffer(data, "<u4", int(self.firsts[-1]), at)
        self.high = np.frombuffer(data, "<u4", int(self.firsts[-1]), at + self.place.nbytes)
        self.words = np.ndarray(len(self.bits) + 1, "<u8", self.bits.tobytes() + bytes(8), strides=(1,))

    def _blocks(self, own: np.ndarray) -> np.ndarray:
        """The ids of these blocks, a row each: each is cut from the eight bytes that begin with its first bit's byte."""
        width = self.width[own].astype(np.uint64)[:, None]
        bit = width * np.arange(self.block, dtype=np.uint64)
        out = self.words[self.start[own][:, None] + (bit >> np.uint64(3)).view(np.int64)] >> (bit & np.uint64(7))
        out = (out & ((np.uint64(1) << width) - np.uint64(1))).astype(np.uint32)
        n = self.firsts[own + 1] - self.firsts[own]
        k = np.repeat(np.arange(len(own)), n)
        e = np.arange(len(k)) + np.repeat(self.firsts[own] - (np.cumsum(n) - n), n)
        out[k, self.place[e]] |= (self.high[e].astype(np.uint64) << width[k, 0]).astype(np.uint32)
        return out + self.least[own][:, None]

    def read_block(self, k: int) -> np.ndarray:
        """The ids of one block."""
        return self._blocks(np.array([k]))[0][: self.n - k * self.block]

    def ids(self) -> np.ndarray:
        parts = [self._blocks(np.arange(k, min(k + 256, self.count))).reshape(-1) for k in range(0, self.count, 256)]
        return np.concatenate(parts)[: self.n] if parts else np.zeros(0, np.uint32)


def write(docs: DataFrame, path: str, end_id: int, tokenizer: str | None = None, doc: str = "doc_id", text: str = "text", segment: int = SEGMENT, percentile: float = 90.0) -> None:
    """Encode each whole text, append ``end_id``, and write all ids to ``path`` in ascending order of ``doc``.

    A null text is empty: it has its end id only. Rows of one id stand together, ordered by text; a null id
    comes first. An empty table gives an empty file. Documents aren't split between segments, so a segment is
    as long as its last document makes it.
    """
    tokenizer = tokenizer or encode.default_path()
    rows = docs.select(F.col(doc).cast("long").alias("doc"), F.col(text).cast("string").alias("text"))
    rows = rows.repartitionByRange("doc", F.xxhash64("text")).sortWithinPartitions("doc", "text")

    @scratch.tidy
    def pack_all(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shard, seq, before = TaskContext.get().partitionId(), 0, 0
        ids, docs, size = [], [], 0

        def flush():
            lens = np.array([len(x) for x in ids], "<u8")
            return pa.RecordBatch.from_pydict({"shard": [shard], "seq": [seq], "before": [before], "n_tokens": [size], "docs": [docs], "lengths": [lens.astype(np.int64)], "payload": [pack(np.concatenate(ids), percentile=percentile)]}, schema=_ARROW)

        for i, got in encode.encoded(batches, tokenizer, end_id):
            ids.append(got)
            docs.append(i)
            size += len(got)
            if size >= segment:
                yield flush()
                seq, before, ids, docs, size = seq + 1, before + size, [], [], 0
        if ids:
            yield flush()

    rows.mapInArrow(pack_all, SCHEMA).write.option("parquet.block.size", 16 << 20).parquet(path)


SCHEMA = "shard int, seq int, before long, n_tokens long, docs array<long>, lengths array<long>, payload binary"
_ARROW = pa.schema([("shard", pa.int32()), ("seq", pa.int32()), ("before", pa.int64()), ("n_tokens", pa.int64()), ("docs", pa.list_(pa.int64())), ("lengths", pa.list_(pa.int64())), ("payload", pa.binary())])


def read(spark: SparkSession, path: str, with_ids: bool = False) -> DataFrame:
    """One row for each document of the files: doc_id, start, n_tokens, ids_crc32, and its ids if asked for.

    Only a total for each shard comes to the driver, as many numbers as the writer had partitions.
    """
    table = spark.read.schema(SCHEMA).parquet(path)
    totals = sorted((r["shard"], r["n"]) for r in table.groupBy("shard").agg(F.sum("n_tokens").alias("n")).collect())
    starts, at = {}, 0
    for shard, n in totals:
        starts[shard], at = at, at + n
    kinds = [("doc_id", pa.int64()), ("start", pa.int64()), ("n_tokens", pa.int64()), ("ids_crc32", pa.int64())] + [("ids", pa.list_(pa.int64()))] * with_ids
    arrow = pa.schema(kinds)

    @scratch.tidy
    def unpack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for k in range(batch.num_rows):
                row = {name: batch.column(name)[k].as_py() for name in ("shard", "before", "docs", "lengths", "payload")}
                ids, ends = Segment(row["payload"]).ids().astype("<u4"), np.cumsum(row["lengths"])
                parts = [ids[e - n : e] for n, e in zip(row["lengths"], ends, strict=True)]
                out = [row["docs"], starts[row["shard"]] + row["before"] + ends - np.array(row["lengths"]), row["lengths"], [zlib.crc32(x.tobytes()) for x in parts]]
                yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, (_, t) in zip(out + [parts] * with_ids, kinds, strict=True)], schema=arrow)

    return table.mapInArrow(unpack, "doc_id long, start long, n_tokens long, ids_crc32 long" + ", ids array<long>" * with_ids)
