"""Best-fit-decreasing packing of token sequences of bounded length, over the whole corpus at once.

Best-fit decreasing treats pieces of one length alike, and bins of one remaining capacity alike. So the packing
of a corpus of any size follows from its histogram of lengths: at most ``capacity`` numbers. The histogram is
packed once, on the driver, with a segment tree over remaining capacities that finds the tightest open bin in
logarithmic time; what comes out is a list of *runs*, each telling which bins and offsets the pieces of one
length get from their rank on. Ranks are counted by partition first, so no task and no driver ever holds the
pieces of one length. There is at most one run for each pair of a length and a remaining capacity, and one
more for each interval of bins that a run cuts, which bounds what is broadcast whatever the corpus.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import encode, scratch

CAPACITY = 4096


class CapacityTree:
    """A segment tree over remaining capacities 0 to ``most``; each leaf counts the open bins that have it."""

    def __init__(self, most: int):
        self.leaves = 1 << max(1, most.bit_length())
        self.count = [0] * (2 * self.leaves)

    def add(self, capacity: int, bins: int) -> None:
        k = capacity + self.leaves
        while k:
            self.count[k] += bins
            k >>= 1

    def tightest(self, length: int) -> int | None:
        """The least capacity of at least ``length`` that an open bin has."""
        k = length + self.leaves
        if self.count[k]:
            return length
        while k > 1:
            if not k & 1 and self.count[k + 1]:
                k += 1
                while k < self.leaves:
                    k = 2 * k + (not self.count[2 * k])
                return k - self.leaves
            k >>= 1
        return None


def plan(histogram: dict[int, int], capacity: int = CAPACITY) -> list[tuple[int, int, int, int, int, int]]:
    """Best-fit decreasing of ``histogram[length]`` pieces of each length.

    Each run (length, first rank, pieces, first bin, pieces a bin, offset) sends the piece of rank first + k to
    bin first + k // per at offset + (k % per) * length. Bins are numbered from 0 without gaps.
    """
    if any(not 0 < x <= capacity for x in histogram):
        raise ValueError(f"a piece must have 1 to {capacity} tokens")
    tree, open_bins, bins, runs = CapacityTree(capacity), {}, 0, []

    def put(left: int, first: int, n: int) -> None:
        if n and left:
            tree.add(left, n)
            open_bins.setdefault(left, []).append((first, n))

    for length in sorted(histogram, reverse=True):
        todo, rank = histogram[length], 0
        while todo:
            left = tree.tightest(length)
            if left is None:
                per = capacity // length
                left, first, n = capacity, bins, -(-todo // per)
                bins += n
            else:
                per = left // length
                first, n = open_bins[left].pop()
                tree.add(left, -n)
                if n > (need := -(-todo // per)):
                    put(left, first + need, n - need)
                    n = need
            pieces = min(todo, n * per)
            runs.append((length, rank, pieces, first, per, capacity - left))
            full, over = divmod(pieces, per)
            put(left - per * length, first, full)
            put(left - over * length, first + full, 1 if over else 0)
            todo, rank = todo - pieces, rank + pieces
    return runs


_PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long, part int, place long"


def pieces(docs: DataFrame, end_id: int, tokenizer: str | None = None, capacity: int = CAPACITY, doc: str = "doc_id", text: str = "text", with_ids: bool = False) -> DataFrame:
    """One row for each piece of each document: its ids and then ``end_id``, cut every ``capacity`` tokens.

    ``part`` and ``place`` number the pieces of one length within a task.
    """
    tokenizer = tokenizer or encode.default_path()
    names = [("doc_id", pa.int64()), ("piece", pa.int32()), ("start", pa.int64()), ("length", pa.int64()), ("ids_crc32", pa.int64()), ("part", pa.int32()), ("place", pa.int64())] + [("ids", pa.list_(pa.int64()))] * with_ids
    arrow = pa.schema(names)

    @scratch.tidy
    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, seen, out = TaskContext.get().partitionId(), np.zeros(capacity + 1, np.int64), []
        for i, ids in encode.encoded(batches, tokenizer, end_id):
            for k, start in enumerate(range(0, len(ids), capacity)):
                own = ids[start : start + capacity].astype("<u4")
                out.append((i, k, start, len(own), zlib.crc32(own.tobytes()), part, int(seen[len(own)])) + (own,) * with_ids)
                seen[len(own)] += 1
            if len(out) >= (64 if with_ids else 8192):
                yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, (_, t) in zip(zip(*out, strict=True), names, strict=True)], schema=arrow)
                out = []
        if out:
            yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, (_, t) in zip(zip(*out, strict=True), names, strict=True)], schema=arrow)

    return docs.select(F.col(doc).cast("long").alias("doc"), F.col(text).cast("string").alias("text")).mapInArrow(cut, _PIECES + ", ids array<long>" * with_ids)


def pack(docs: DataFrame, end_id: int, tokenizer: str | None = None, capacity: int = CAPACITY, doc: str = "doc_id", text: str = "text", with_ids: bool = False) -> DataFrame:
    """Pack all documents into sequences of at most ``capacity`` tokens: doc_id, piece, start, length, ids_crc32,
    sequence_id and offset of each piece (and its ids, if asked for).

    A null or empty text is one piece, the end id. Rows of one id (or of none) are documents of their own.
    An empty table gives no rows. Offsets in a sequence have no gaps.
    """
    table = scratch.stored(pieces(docs, end_id, tokenizer, capacity, doc, text, with_ids), "pieces")
    counts = table.groupBy("part", "length").agg(F.count("*").alias("n"))
    before = counts.select("part", "length", (F.sum("n").over(Window.partitionBy("length").orderBy("part")) - F.col("n")).alias("before"))
    histogram = {r["length"]: r["n"] for r in table.groupBy("length").agg(F.count("*").alias("n")).collect()}
    runs = np.array(sorted(plan(histogram, capacity)), np.int64).reshape(-1, 6)
    runs = table.sparkSession.sparkContext.broadcast((runs, runs[:, 0] * (1 << 48) + runs[:, 1]))
    kept = ["doc_id", "piece", "start", "length", "ids_crc32"] + ["ids"] * with_ids

    @scratch.tidy
    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table, keys = runs.value
        for batch in batches:
            length = batch.column("length").to_numpy()
            rank = batch.column("rank").to_numpy()
            run = table[np.searchsorted(keys, length * (1 << 48) + rank, "right") - 1] if batch.num_rows else table[:0]
            k = rank - run[:, 1]
            yield pa.RecordBatch.from_arrays([*(batch.column(x) for x in kept), pa.array(run[:, 3] + k // run[:, 4]), pa.array(run[:, 5] + k % run[:, 4] * length)], names=[*kept, "sequence_id", "offset"])

    ranked = table.join(before, ["part", "length"]).withColumn("rank", F.col("before") + F.col("place")).select(*kept, "rank")
    kinds = dict(ranked.dtypes)
    return ranked.mapInArrow(place, ", ".join(f"{x} {kinds[x]}" for x in kept) + ", sequence_id long, offset long")
