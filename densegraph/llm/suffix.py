"""Exact removal of repeated passages, keeping the first: longest previous factors over suffixes in sorted order.

A byte goes if it lies in a string of ``length`` bytes that also starts earlier (at a smaller document id, or
earlier in the same document). Such a string starts at p if the longest previous factor of the suffix at p has
``length`` bytes or more. No machine can sort the suffixes of a whole corpus, so they are dealt out by content:

1. *Anchors.* Of the grams of ``GRAM`` bytes in a window of ``length`` bytes, the one of least hash is the
   window's anchor; equal windows have equal anchors, at equal offsets. Neighbouring windows mostly share one,
   so a text has an anchor for each ``length`` / 3 bytes, with the run of windows that it anchors.
2. Runs are dealt out by the anchor's gram. Of runs of equal content only the first is compared any further; the
   others' windows are removed. Tasks do this for their own texts before anything is shuffled, so a passage that
   a third of all documents hold costs one row a task.
3. Where a gram has runs of different content (at the ends of copied passages), the first of each content sends
   its bytes. A bucket's windows are put in suffix order, with the common prefixes of neighbours; of each window the
   nearest smaller position before and after it in that order gives its longest previous factor, and where that has
   ``length`` bytes the window goes.
4. Removed ranges meet their texts again, one shuffle by document.

Comparisons in step 2 are by 128 bits of hash, in step 3 by bytes.
"""

from __future__ import annotations

import itertools
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import scratch, textscan
from .textscan import U64

GRAM = 24
#: Anchors that a task gathers before it combines them (50 bytes each, and as much again while they are sorted).
FLUSH = 150_000
NOBODY = -(1 << 63)
#: Text bytes for each partition; a partition has two buckets.
SHARE = 16_000_000
#: Document ids that are broadcast at most (8 bytes each).
BROADCAST_IDS = 500_000

_ANCHOR = ("<u8", "<u8", "<i8", "<i8", "<u4", "u1", "u1")  # gram, content, document, tag, first start, anchor's offset, windows
_RANGE = ("<i8", "<i8", "<u4", "<u4")  # document, tag, start, end


def _blob(columns: list[np.ndarray], kinds: tuple[str, ...]) -> bytes:
    return b"".join(c.astype(k).tobytes() for c, k in zip(columns, kinds, strict=True))


def _columns(blobs: list[bytes], kinds: tuple[str, ...]) -> list[np.ndarray]:
    size, parts = sum(np.dtype(k).itemsize for k in kinds), [[] for _ in kinds]
    for b in blobs:
        n, at = len(b) // size, 0
        for out, k in zip(parts, kinds, strict=True):
            out.append(np.frombuffer(b, k, n, at))
            at += out[-1].nbytes
    return [np.concatenate(p) if p else np.zeros(0, k) for p, k in zip(parts, kinds, strict=True)]


def sparks_xxhash64(x: np.ndarray) -> np.ndarray:
    """What Spark's xxhash64 gives for a bigint."""
    p1, p2, p3, p4, p5 = (U64(p) for p in (0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x85EBCA77C2B2AE63, 0x27D4EB2F165667C5))
    turn = lambda v, n: (v << U64(n)) | (v >> U64(64 - n))
    h = np.full(len(x), 42, U64) + p5 + U64(8)
    h ^= turn(x.astype(np.int64).view(U64) * p2, 31) * p1
    h = turn(h, 27) * p1 + p4
    h ^= h >> U64(33)
    h *= p2
    h ^= h >> U64(29)
    h *= p3
    h ^= h >> U64(32)
    return h.view(np.int64)


def anchors(buf: np.ndarray, at: np.ndarray, length: int) -> tuple[np.ndarray, ...]:
    """Of the rows of ``at`` in ``buf``: gram and content hash, row, first start in ``buf``, offset of the anchor
    from it and number of windows, of each run of windows with one anchor."""
    wide, n = length - GRAM + 1, len(buf)
    if n < length:
        return tuple(np.zeros(0, k) for k in ("<u8", "<u8", "<i8", "<i8", "<i8", "<i8"))
    sums, place = textscan.prefix_hash(buf), np.arange(n - GRAM + 1)
    gram = textscan.range_hash(sums, place, place + GRAM)
    bits = max(1, int(n).bit_length())
    least, size = (gram >> U64(bits) << U64(bits)) | place.astype(U64), 1
    while 2 * size <= wide:
        least, size = np.minimum(least[:-size], least[size:]), 2 * size
    windows = n - length + 1
    least = np.minimum(least[:windows], least[wide - size : wide - size + windows])
    anchor = (least & U64((1 << bits) - 1)).astype(np.int64)
    inside = np.zeros(n + 1, np.int8)
    sizes = np.diff(at)
    fits = sizes >= length
    np.add.at(inside, at[:-1][fits], 1)
    np.add.at(inside, at[1:][fits] - length + 1, -1)
    own = np.flatnonzero(np.cumsum(inside[:windows], dtype=np.int8))
    if not len(own):
        return tuple(np.zeros(0, k) for k in ("<u8", "<u8", "<i8", "<i8", "<i8", "<i8"))
    a = anchor[own]
    new = np.flatnonzero(np.concatenate(([True], (a[1:] != a[:-1]) | (own[1:] != own[:-1] + 1))))
    count = np.diff(np.concatenate((new, [len(own)])))
    first, a = own[new], a[new]
    content = textscan.mix(textscan.range_hash(sums, first, first + count - 1 + length) + (a - first).astype(U64) * U64(0x9E3779B97F4A7C15) + count.astype(U64) * U64(0xD1B54A32D192ED03))
    return gram[a], content, np.searchsorted(at, first, "right") - 1, first, a - first, count


def _text_anchors(batch: pa.RecordBatch, length: int) -> Iterator[list[np.ndarray]]:
    """Anchor columns of a batch of (d, tag, text)."""
    data, at = textscan.texts(batch.column(2))
    doc, tag = batch.column(0).to_numpy(), batch.column(1).to_numpy()
    for i, j in textscan.groups(at):
        if j - i > 1 or at[j] - at[i] <= 2 * textscan.GROUP:
            g, u, row, s, off, n = anchors(data[at[i] : at[j]], at[i : j + 1] - at[i], length)
            yield [g, u, doc[i + row], tag[i + row], s + at[i] - at[i + row], off, n]
        else:
            for k in range(0, int(at[j] - at[i]), textscan.GROUP):
                piece = data[at[i] + k : min(at[j], at[i] + k + textscan.GROUP + length - 1)]
                g, u, row, s, off, n = anchors(piece, np.array([0, len(piece)]), length)
                yield [g, u, doc[i + row], tag[i + row], s + k, off, n]


def _firsts(cols: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Order by gram, content and start; in that order, where contents begin, and which rows are later than the first."""
    g, u, d, _, s = cols[:5]
    order = np.lexsort((s, d, u, g))
    g, u, d, s = g[order], u[order], d[order], s[order]
    new = np.concatenate(([True], (g[1:] != g[:-1]) | (u[1:] != u[:-1]))) if len(g) else np.zeros(0, bool)
    head = np.flatnonzero(new)[np.cumsum(new) - 1] if len(g) else np.zeros(0, int)
    return order, new, (d != d[head]) | (s != s[head])


def _merged(d: np.ndarray, tag: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> list[np.ndarray]:
    """The union of ranges, by document."""
    if not len(d):
        return [d, tag, lo, hi]
    order = np.lexsort((lo, tag, d))
    d, tag, lo, hi = d[order], tag[order], lo[order].astype(np.int64), hi[order].astype(np.int64)
    row = np.cumsum(np.concatenate(([0], (d[1:] != d[:-1]) | (tag[1:] != tag[:-1]))))
    far = np.maximum.accumulate(hi + row * (1 << 33)) - row * (1 << 33)
    new = np.flatnonzero(np.concatenate(([True], (row[1:] != row[:-1]) | (lo[1:] > far[:-1]))))
    return [d[new], tag[new], lo[new], np.maximum.reduceat(far, new)]


_OUT = pa.schema([("bucket", pa.int32()), ("kind", pa.int32()), ("blob", pa.binary())])
_SQL = "bucket int, kind int, blob binary"
ANCHORS, RANGES, WANTED, BYTES, TEXT = range(5)


def _dealt(cols: list[np.ndarray], by: np.ndarray, kind: int, kinds: tuple[str, ...]) -> pa.RecordBatch:
    """One blob for each value of ``by``."""
    if not len(by):
        return pa.RecordBatch.from_pylist([], schema=_OUT)
    order = np.argsort(by, kind="stable")
    by, cols = by[order], [c[order] for c in cols]
    new = np.flatnonzero(np.concatenate(([True], by[1:] != by[:-1])))
    ends = np.append(new[1:], len(by))
    blobs = [_blob([c[a:b] for c in cols], kinds) for a, b in zip(new, ends, strict=True)]
    return pa.RecordBatch.from_arrays([pa.array(by[new], pa.int32()), pa.array(np.full(len(new), kind), pa.int32()), pa.array(blobs, pa.binary())], schema=_OUT)


def _by_document(d: np.ndarray, tag: np.ndarray, buckets: int) -> np.ndarray:
    """Documents are dealt out by id and text, so that those without an id don't meet in one bucket."""
    return np.mod(sparks_xxhash64(d ^ tag), buckets)


def _buckets(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, dict[int, list[bytes]]]]:
    """The blobs of each bucket by kind; the rows come sorted by bucket."""
    last, got = None, {}
    for batch in batches:
        for b, kind, blob in zip(*(batch.column(i).to_pylist() for i in range(3)), strict=True):
            if b != last and got:
                yield last, got
                got = {}
            last = b
            got.setdefault(kind, []).append(blob)
    if got:
        yield last, got


def with_texts(blobs: DataFrame, texts: DataFrame, parts: int, buckets: int) -> DataFrame:
    """Blobs (bucket, kind, blob), dealt out by document, and texts (d, tag, text, rest): a bucket's together, the blobs first."""
    if "rest" not in texts.columns:
        texts = texts.withColumn("rest", F.lit(0))
    rest = F.lit(None).cast(texts.schema["rest"].dataType)
    both = blobs.select("bucket", "kind", "blob", F.lit(0).cast("long").alias("d"), F.lit(0).cast("long").alias("tag"), F.lit("").alias("text"), rest.alias("rest"))
    bucket = F.pmod(F.xxhash64(F.col("d").bitwiseXOR(F.col("tag"))), F.lit(buckets)).cast("int").alias("bucket")
    both = both.union(texts.select(bucket, F.lit(TEXT), F.lit(None).cast("binary"), "d", "tag", "text", "rest"))
    return both.repartition(parts, "bucket").sortWithinPartitions("bucket", "kind")


def with_ranges(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, str, object, list[tuple[int, int]]]]:
    """(d, text, rest, its ranges) of each text of ``with_texts``, its blobs being ranges."""
    last, ranges, blobs = None, None, []
    for batch in batches:
        for k in range(0, batch.num_rows, 256):
            for b, kind, blob, d, tag, text, rest in zip(*(c.to_pylist() for c in batch.slice(k, 256).columns), strict=True):
                if b != last:
                    last, ranges, blobs = b, None, []
                if kind != TEXT:
                    blobs.append(blob)
                    continue
                if ranges is None:
                    ranges = _merged(*_columns(blobs, _RANGE))
                i, j = np.searchsorted(ranges[0], d), np.searchsorted(ranges[0], d, "right")
                own = ranges[1][i:j] == tag
                yield d, text, rest, list(zip(ranges[2][i:j][own].tolist(), ranges[3][i:j][own].tolist(), strict=True))


def _ranks(data: np.ndarray, most: int) -> tuple[dict[int, np.ndarray], np.ndarray]:
    """Ranks of all places by their next 2, 4, 8, ... bytes (the greatest power of two up to ``most``), and by ``most``."""
    n = len(data)
    wide = np.zeros(n + most, np.int32)
    wide[:n] = data
    ranks, size = {1: wide[:n], 2: wide[:n] << 8 | wide[1 : n + 1]}, 2

    def joined(by: np.ndarray, step: int) -> np.ndarray:
        """Ranks by two ranks, the second one ``step`` bytes on."""
        bits, room = max(16, n.bit_length()), max(1, n.bit_length())
        by, after = by.astype(np.int64), np.zeros(n, np.int64)
        after[: n - step] = by[step:]
        if 2 * bits + room <= 63:
            key = np.sort(by << (bits + room) | after << room | np.arange(n))
            place, key = key & ((1 << room) - 1), key >> room
        else:
            place = np.lexsort((after, by))
            key = by[place] << 31 | after[place]
        out = np.empty(n, np.int32)
        out[place] = np.cumsum(np.concatenate(([0], key[1:] != key[:-1]))) if n else 0
        return out

    while 2 * size <= most:
        ranks[2 * size] = joined(ranks[size], size)
        size *= 2
    return ranks, joined(ranks[size], most - size) if most > size else ranks[size]


def _nearest_smaller(position: np.ndarray, common: np.ndarray) -> np.ndarray:
    """Of each suffix in suffix order, the common prefix with the nearest one before it of a smaller position (0
    without one); ``common`` holds the common prefixes with the suffix just before.

    All walk at once: a suffix whose candidate isn't smaller goes on to that one's own candidate, and whatever lies
    between is no smaller than the candidate was, hence than the suffix.
    """
    n = len(position)
    to, least = np.arange(n) - 1, common.copy()
    walking = np.flatnonzero(to >= 0)
    while len(walking := walking[position[to[walking]] >= position[walking]]):
        at = to[walking]
        to_next, least_next = to[at], np.minimum(least[walking], least[at])
        to[walking], least[walking] = to_next, least_next
        walking = walking[to_next >= 0]
    return np.where(to >= 0, least, 0)


def longest_previous_factors(data: np.ndarray, starts: np.ndarray, position: np.ndarray, most: int) -> np.ndarray:
    """For each place of ``starts`` in ``data``, how many bytes from it on (up to ``most``; so many must follow it)
    also begin at a smaller one of their ``position``s. Equal positions aren't earlier than each other."""
    n = len(starts)
    if not n:
        return np.zeros(0, np.int64)
    ranks, rank = _ranks(data, most)
    order = np.argsort(rank[starts], kind="stable")
    at, own = starts[order], position[order]
    common, a, b = np.zeros(n, np.int64), at[1:], at[:-1]
    for size in sorted(ranks, reverse=True):
        got = common[1:]
        on = np.flatnonzero(got + size <= most)
        got[on] += size * (ranks[size][a[on] + got[on]] == ranks[size][b[on] + got[on]])
    before = _nearest_smaller(own, common)
    after = _nearest_smaller(own[::-1], np.concatenate((common[1:], [0]))[::-1])[::-1]
    out = np.empty(n, np.int64)
    out[order] = np.maximum(before, after)
    return out


def _by_gram(grams: np.ndarray, sizes: np.ndarray, limit: int = 1 << 18) -> Iterator[np.ndarray]:
    """Runs in groups of about ``limit`` bytes; those of one gram stay together, as equal windows have one gram."""
    order = np.argsort(grams, kind="stable")
    first = np.flatnonzero(np.concatenate(([True], np.diff(grams[order]) > 0))) if len(order) else np.zeros(0, int)
    ends, before = np.append(first[1:], len(order)), np.concatenate(([0], np.cumsum(sizes[order])))
    at = 0
    for end in ends.tolist():
        if before[end] - before[at] >= limit or end == len(order):
            yield order[at:end]
            at = end


def _compared(cols: list[np.ndarray], data: np.ndarray, at: np.ndarray, length: int) -> list[np.ndarray]:
    """Ranges to remove among runs; ``data`` holds their bytes, each run's from ``at`` on."""
    _, d, tag, s, _, n = (c.astype(np.int64) if c.dtype != np.dtype("<u8") else c for c in cols)
    run = np.repeat(np.arange(len(n)), n)
    step = np.arange(len(run)) - np.repeat(np.cumsum(n) - n, n)
    start = s[run] + step
    order = np.lexsort((start, d[run]))
    o, e = d[run][order], start[order]
    position = np.empty(len(run), np.int64)
    position[order] = np.cumsum(np.concatenate(([0], (o[1:] != o[:-1]) | (e[1:] != e[:-1])))) if len(run) else 0
    gone = longest_previous_factors(data, at[run] + step, position, length) >= length
    return [d[run][gone], tag[run][gone], start[gone], start[gone] + length]


def remove_repeats(docs: DataFrame, length: int = 100, doc: str = "doc_id", text: str = "text", with_text: bool = False, keep: list[str] | None = None) -> DataFrame:
    """One row for each row of ``docs``: doc_id, n_bytes, spans (maximal removed runs, as bytes start..end-1), kept
    (the other bytes) and, if asked for, kept_text (their characters; one that is cut through stays whole).
    ``keep`` names columns of ``docs`` that are wanted too, in a struct ``rest``.

    A null text is empty, a text shorter than ``length`` stays whole. A null doc_id is before all others. Rows of
    one doc_id have one place in the order, so equal rows are treated alike: none is earlier than the other. A very
    long text is read in pieces. An empty table gives no rows; columns that aren't named here are not read.
    """
    if length < 2 * GRAM or length - GRAM > 255:
        raise ValueError(f"length must be {2 * GRAM} to {255 + GRAM}")
    spark = docs.sparkSession
    parts, _ = scratch.partitions(docs, text, SHARE)
    buckets = 2 * parts
    rest = F.struct(*(F.col(c) for c in keep)) if keep else F.lit(0)
    whole = docs.select(F.coalesce(F.col(doc).cast("long"), F.lit(NOBODY)).alias("d"), F.coalesce(F.col(text).cast("string"), F.lit("")).alias("text"), rest.alias("rest"))
    whole = whole.select("d", F.xxhash64("text").alias("tag"), "text", "rest")
    source = whole.select("d", "tag", "text")

    @scratch.tidy
    def find(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def combined(held):
            cols = [np.concatenate(x) for x in zip(*held, strict=True)]
            order, new, later = _firsts(cols)
            cols = [c[order] for c in cols]
            g, _, d, tag, s, _, n = (c[later] for c in cols)
            ranges = _merged(d, tag, s, s + n - 1 + length)
            yield _dealt(ranges, _by_document(ranges[0], ranges[1], buckets), RANGES, _RANGE)
            cols = [c[~later] for c in cols]
            yield _dealt(cols, (cols[0] % U64(buckets)).astype(np.int64), ANCHORS, _ANCHOR)

        held, size = [], 0
        for batch in batches:
            for cols in _text_anchors(batch, length):
                held.append(cols)
                size += len(cols[0])
                if size >= FLUSH:
                    yield from combined(held)
                    held, size = [], 0
        if held:
            yield from combined(held)

    @scratch.tidy
    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for bucket, got in _buckets(batches):
            for blob in got.get(RANGES, []):
                yield pa.RecordBatch.from_arrays([pa.array([bucket], pa.int32()), pa.array([RANGES], pa.int32()), pa.array([blob], pa.binary())], schema=_OUT)
            cols = _columns(got.get(ANCHORS, []), _ANCHOR)
            order, new, later = _firsts(cols)
            cols = [c[order] for c in cols]
            d, tag, s, n = (cols[k][later] for k in (2, 3, 4, 6))
            ranges = _merged(d, tag, s, s.astype(np.int64) + n - 1 + length)
            yield _dealt(ranges, _by_document(ranges[0], ranges[1], buckets), RANGES, _RANGE)
            grams = cols[0]
            start = np.flatnonzero(np.concatenate(([True], grams[1:] != grams[:-1]))) if len(grams) else np.zeros(0, int)
            contents = np.add.reduceat(new.astype(np.int64), start) if len(start) else np.zeros(0, int)
            wanted = ~later & np.repeat(contents > 1, np.diff(np.append(start, len(grams)))) if len(grams) else ~later
            own = [cols[k][wanted] for k in (0, 2, 3, 4, 5, 6)]
            yield _dealt(own, _by_document(own[1], own[2], buckets), WANTED, _WANTED)

    found = source.mapInArrow(find, _SQL).repartition(parts, "bucket").sortWithinPartitions("bucket").mapInArrow(compare, _SQL)
    found = scratch.stored(found, "repeats")

    @scratch.tidy
    def ids(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for blob in batch.column(0).to_pylist():
                yield pa.RecordBatch.from_arrays([pa.array(textscan.distinct(_columns([blob], _WANTED)[1]))], names=["d"])

    asked = found.where(F.col("kind") == WANTED)
    who = scratch.stored(asked.select("blob").mapInArrow(ids, "d long").distinct(), "asked")
    who = F.broadcast(who) if who.count() <= BROADCAST_IDS else who

    @scratch.tidy
    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, wants, blobs, held, size = None, None, [], [], 0
        parts = (batch.slice(k, 256) for batch in batches for k in range(0, batch.num_rows, 256))
        for b, kind, blob, d, tag, text, _ in (row for part in parts for row in zip(*(c.to_pylist() for c in part.columns), strict=True)):
            if b != last:
                last, wants, blobs = b, None, []
            if kind != TEXT:
                blobs.append(blob)
                continue
            if wants is None:
                cols = _columns(blobs, _WANTED)
                order = np.lexsort((cols[2], cols[1]))
                wants = [c[order] for c in cols]
            i, j = np.searchsorted(wants[1], d), np.searchsorted(wants[1], d, "right")
            own = [c[i:j][wants[2][i:j] == tag] for c in wants]
            if len(own[0]):
                raw = text.encode()
                held.append((own, [raw[s : s + n - 1 + length] for s, n in zip(own[3].tolist(), own[5].tolist(), strict=True)]))
                size += len(own[0])
                if size >= 100_000:
                    yield _with_bytes(held, buckets)
                    held, size = [], 0
        if held:
            yield _with_bytes(held, buckets)

    @scratch.tidy
    def resolve(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for _, got in _buckets(batches):
            cols, data = _read_bytes(got[BYTES])
            sizes = cols[5].astype(np.int64) - 1 + length
            at = np.cumsum(sizes) - sizes
            for own in _by_gram(cols[0], sizes):
                piece = np.concatenate([data[a : a + n] for a, n in zip(at[own].tolist(), sizes[own].tolist(), strict=True)])
                ranges = _merged(*_compared([c[own] for c in cols], piece, np.cumsum(sizes[own]) - sizes[own], length))
                yield _dealt(ranges, _by_document(ranges[0], ranges[1], buckets), RANGES, _RANGE)

    fragments = with_texts(asked, source.join(who, "d", "left_semi"), parts, buckets).mapInArrow(cut, _SQL)
    more = fragments.repartition(parts, "bucket").sortWithinPartitions("bucket").mapInArrow(resolve, _SQL)

    kinds = [("doc_id", pa.int64()), ("n_bytes", pa.int64()), ("spans", pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))), ("kept", pa.binary())] + [("kept_text", pa.string())] * with_text

    @scratch.tidy
    def remove(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        first = next(batches, None)
        if first is None:
            return
        names = kinds + [("rest", first.schema.field("rest").type)] * bool(keep)

        def rows(out):
            return pa.RecordBatch.from_arrays([pa.array(x, t) for x, (_, t) in zip(zip(*out, strict=True), names, strict=True)], schema=pa.schema(names))

        out = []
        for d, text, own, spans in with_ranges(itertools.chain([first], batches)):
            raw, at, kept = text.encode(), 0, []
            for lo, hi in spans:
                kept.append(raw[at:lo])
                at = hi
            kept = b"".join([*kept, raw[at:]])
            out.append((None if d == NOBODY else d, len(raw), [{"start": x, "end": y} for x, y in spans], kept) + ((_characters(raw, spans),) if with_text else ()) + (own,) * bool(keep))
            if len(out) >= 256:
                yield rows(out)
                out = []
        if out:
            yield rows(out)

    removed = found.where(F.col("kind") == RANGES).union(more)
    schema = T.StructType.fromDDL("doc_id long, n_bytes long, spans array<struct<start:long,end:long>>, kept binary" + ", kept_text string" * with_text)
    if keep:
        schema = schema.add("rest", whole.schema["rest"].dataType)
    return with_texts(removed, whole, parts, buckets).mapInArrow(remove, schema)


def _characters(raw: bytes, spans: list[tuple[int, int]]) -> str:
    """The text without the spans, each drawn in to whole characters."""
    at, kept = 0, []
    for lo, hi in spans:
        while lo < hi and raw[lo] & 0xC0 == 0x80:
            lo += 1
        while hi > lo and hi < len(raw) and raw[hi] & 0xC0 == 0x80:
            hi -= 1
        kept.append(raw[at:lo])
        at = hi
    return b"".join([*kept, raw[at:]]).decode()


_WANTED = ("<u8", "<i8", "<i8", "<u4", "u1", "u1")  # gram, document, tag, first start, anchor's offset, windows


def _with_bytes(held: list, buckets: int) -> pa.RecordBatch:
    """Wanted runs with their bytes, dealt out by gram: a count, the columns, the bytes."""
    cols = [np.concatenate(x) for x in zip(*(own for own, _ in held), strict=True)]
    pieces = [p for _, own in held for p in own]
    by = (cols[0] % U64(buckets)).astype(np.int64)
    order = np.argsort(by, kind="stable")
    new = np.flatnonzero(np.concatenate(([True], by[order][1:] != by[order][:-1])))
    names, blobs = [], []
    for a, b in zip(new, np.append(new[1:], len(order)), strict=True):
        k = order[a:b]
        names.append(int(by[k[0]]))
        blobs.append(len(k).to_bytes(8, "little") + _blob([c[k] for c in cols], _WANTED) + b"".join(pieces[i] for i in k))
    return pa.RecordBatch.from_arrays([pa.array(names, pa.int32()), pa.array([BYTES] * len(names), pa.int32()), pa.array(blobs, pa.binary())], schema=_OUT)


def _read_bytes(blobs: list[bytes]) -> tuple[list[np.ndarray], np.ndarray]:
    size, heads, data = sum(np.dtype(k).itemsize for k in _WANTED), [], []
    for b in blobs:
        end = 8 + size * int.from_bytes(b[:8], "little")
        heads.append(b[8:end])
        data.append(np.frombuffer(b, np.uint8, offset=end))
    return _columns(heads, _WANTED), np.concatenate(data)
