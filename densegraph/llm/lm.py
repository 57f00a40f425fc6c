"""Scores of texts by a model of word pairs whose counts are in a log-frequency Bloom filter.

Counting. Texts are put in blocks; each block's words and pairs are counted by hash (those of other texts than
training ones with 0), and dealt out by the leading bits of the hash (*ranges*). A range's task adds them up; it owns
one segment of the filter, from which it answers each block in the order of its grams. A count has a level: 1 to 15 each have their own, and above there are four to each doubling. For a pair of level q the events
(pair, 1) to (pair, q) are set, singletons too, so that repeated membership probes with rising levels give back its
level, hence its count. A segment has ``bits_per_event`` bits for each event, however many there are, so false
positives are as rare at any size: (1 - exp(-PROBES / bits)) ** PROBES, 0.4 % a probe with 12 bits.

Scoring, with counts c of words exact and those of pairs by probes:

    P(w)        = (c(w) + 1) / (N + V + 1)
    P(w | v)    = (c(vw) + a P(w)) / (c(v) + a),       a = c(v) ** 0.7, about the number of different followers

Each line sums to one over all words and one unknown word, as the followers' counts add up to their context's; what
remains is the rounding of counts above 15, and false positives; a pair counts no more than its first word.

Beside it stands the exact add-one unigram score. The answers (levels, and the words' exact counts) meet their blocks'
texts again. So each gram of a block is shuffled once, no task holds the vocabulary or more of the filter than a
segment, and nothing of it is broadcast.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import langid, scratch, textscan
from .textscan import U64

START, END = U64(0x243F6A8885A308D3), U64(0x13198A2E03707344)
#: Tokens that a task holds before it adds up equal ones; text bytes in a block; text bytes for each range.
HELD, BLOCK, RANGE = 2_000_000, 12_000_000, 8_000_000
PROBES = 6
ONE, MORE = 0, 1
#: Bits of a hash of a pair; the low ``LOW`` are written as they are, the others by their order.
BITS, LOW = 52, 32
#: The least count of each level from 1 on, and the middle of the range of counts that each level (from 0) stands for.
LEAST = np.array([*range(1, 16), *((16 + 4 * k) << j for j in range(36) for k in range(4))], np.int64)
MIDDLE = np.array([0.0, *(LEAST[:-1] + LEAST[1:] - 1) / 2.0, float(LEAST[-1])])
FOLLOWERS = 0.7


def _thin(hashes: np.ndarray, bits: int, counts: np.ndarray | None = None) -> bytes:
    """Sorted hashes of one range of pairs, in some 34 bits each: their low bytes, and a bitmap that has a
    one for each hash and a zero for each step of the high bits. Counts follow, those over 254 apart."""
    n, most = len(hashes), 1 << (BITS - LOW - bits)
    mark = np.zeros(n + most, np.uint8)
    mark[((hashes >> U64(LOW)).astype(np.int64) & (most - 1)) + np.arange(n)] = 1
    head = n.to_bytes(8, "little") + (hashes & U64((1 << LOW) - 1)).astype("<u4").tobytes() + np.packbits(mark).tobytes()
    return head if counts is None else head + np.minimum(counts, 255).astype(np.uint8).tobytes() + counts[counts > 254].astype("<u8").tobytes()


def _full(blob: bytes, bits: int, k: int, counted: bool = True) -> tuple[np.ndarray, np.ndarray | None]:
    """What ``_thin`` was given, for range ``k``."""
    n, most = int.from_bytes(blob[:8], "little"), 1 << (BITS - LOW - bits)
    at = 8 + 4 * n
    size = -(-(n + most) // 8)
    high = np.flatnonzero(np.unpackbits(np.frombuffer(blob, np.uint8, size, at), count=n + most)) - np.arange(n) + k * most
    hashes = (high.astype(U64) << U64(LOW)) | np.frombuffer(blob, "<u4", n, 8)
    if not counted:
        return hashes, None
    counts = np.frombuffer(blob, np.uint8, n, at + size).astype(np.int64)
    counts[counts == 255] = np.frombuffer(blob, "<u8", offset=at + size + n).astype(np.int64)
    return hashes, counts


def _packed(hashes: np.ndarray, counts: np.ndarray | None = None) -> bytes:
    """Sorted hashes as differences of as few bytes as they need, and counts, those over 254 apart."""
    n = len(hashes)
    step = np.diff(hashes, prepend=U64(0)) if n else hashes
    wide = max(1, (int(step.max()).bit_length() + 7) // 8) if n else 1
    body = np.ascontiguousarray(step.astype("<u8").view(np.uint8).reshape(n, 8)[:, :wide].T).tobytes()
    head = n.to_bytes(8, "little") + wide.to_bytes(1, "little")
    if counts is None:
        return head + body
    return head + body + np.minimum(counts, 255).astype(np.uint8).tobytes() + counts[counts > 254].astype("<u8").tobytes()


def _unpacked(blob: bytes, counted: bool = True) -> tuple[np.ndarray, np.ndarray | None]:
    n, wide = int.from_bytes(blob[:8], "little"), blob[8]
    step = np.zeros((n, 8), np.uint8)
    step[:, :wide] = np.frombuffer(blob, np.uint8, n * wide, 9).reshape(wide, n).T
    hashes = np.cumsum(step.view("<u8").ravel(), dtype=U64)
    if not counted:
        return hashes, None
    counts = np.frombuffer(blob, np.uint8, n, 9 + n * wide).astype(np.int64)
    counts[counts == 255] = np.frombuffer(blob, "<u8", offset=9 + n * wide + n).astype(np.int64)
    return hashes, counts


def _question(words: np.ndarray, grams: np.ndarray, bits: int, counts: np.ndarray, more: np.ndarray) -> bytes:
    head = _packed(words, counts)
    return len(head).to_bytes(8, "little") + head + _thin(grams, bits, more)


def _asked(blob: bytes, bits: int, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    n = 8 + int.from_bytes(blob[:8], "little")
    return *_unpacked(blob[8:n]), *_full(blob[n:], bits, k)


def _added(hashes: list[np.ndarray], counts: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    h, c = (np.concatenate(x) if x else np.zeros(0, k) for x, k in ((hashes, U64), (counts, np.int64)))
    if not len(h):
        return h, c
    order = np.argsort(h, kind="stable")
    h, c = h[order], c[order]
    new = np.flatnonzero(np.concatenate(([True], h[1:] != h[:-1])))
    return h[new], np.add.reduceat(c, new)


def _summed(hashes: list[np.ndarray], counts: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """The same of hashes of ``BITS`` bits: counts are sorted with them in the bits that are left, large ones in parts."""
    room = 64 - BITS
    most = (1 << room) - 1
    h, c = (np.concatenate(x) if x else np.zeros(0, k) for x, k in ((hashes, U64), (counts, np.int64)))
    if not len(h):
        return h, c
    big = np.flatnonzero(c > most)
    more, extra = h[big], c[big] - most
    key = np.sort((h << U64(room)) | np.minimum(c, most).astype(U64))
    h, c = key >> U64(room), (key & U64(most)).astype(np.int64)
    new = np.flatnonzero(np.concatenate(([True], h[1:] != h[:-1])))
    h, c = h[new], np.add.reduceat(c, new)
    np.add.at(c, np.searchsorted(h, more), extra)
    return h, c


def tokens(column: pa.Array) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """For each group of rows i..j-1: their tokens (words, then one end) and the j-i+1 places where rows start."""
    for i, j, words, first in textscan.hashed_words(column):
        rows = j - i
        out = np.full(len(words) + rows, END, U64)
        out[np.arange(len(words)) + np.repeat(np.arange(rows), np.diff(first))] = words
        yield i, j, out, first + np.arange(rows + 1)


def _grams(words: np.ndarray, first: np.ndarray) -> np.ndarray:
    """The hash of each token with the one before it (a start, for a text's first)."""
    before = np.concatenate(([START], words[:-1]))
    before[first[:-1]] = START
    return textscan.mix(before * U64(0x9E3779B97F4A7C15) + words) >> U64(64 - BITS)


def _ranges(hashes: np.ndarray, bits: int, width: int = 64) -> np.ndarray:
    """Where each of the 2**bits ranges starts in sorted hashes of ``width`` bits."""
    edges = np.arange(1 << bits, dtype=U64) << U64(width - bits) if bits else np.zeros(1, U64)
    return np.append(np.searchsorted(hashes, edges), len(hashes))


_OUT = pa.schema([("bucket", pa.int32()), ("kind", pa.int32()), ("blob", pa.binary())])


def _rows(rows: list[tuple]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(x, f.type) for x, f in zip(zip(*rows, strict=True), _OUT, strict=True)] if rows else [pa.array([], f.type) for f in _OUT], schema=_OUT)


def _places(hashes: np.ndarray, level: int, k: int, size: int) -> np.ndarray:
    return (textscan.mix(hashes + U64((level * PROBES + k) * 0x9E3779B97F4A7C15 & (1 << 64) - 1)) % U64(size)).astype(np.int64)


def levels_of(counts: np.ndarray) -> np.ndarray:
    """The level of each count; 0 of none."""
    return np.searchsorted(LEAST, counts, "right")


def segment(hashes: np.ndarray, counts: np.ndarray, bits_per_event: int) -> bytes:
    """The filter's segment for these grams."""
    level = levels_of(counts)
    events = int(level.sum())
    if not events:
        return b""
    size = max(64, -(-events * bits_per_event // 8) * 8)
    bits = np.zeros(size, bool)
    for q in range(1, int(level.max()) + 1):
        hashes, level = hashes[level >= q], level[level >= q]
        for k in range(PROBES):
            bits[_places(hashes, q, k, size)] = True
    return np.packbits(bits, bitorder="little").tobytes()


def levels(blob: bytes, hashes: np.ndarray) -> np.ndarray:
    """The level of each gram by probes of a segment; 0 without one."""
    out, alive, data = np.zeros(len(hashes), np.uint8), np.arange(len(hashes) if blob else 0), np.frombuffer(blob, np.uint8)
    for q in range(1, len(LEAST) + 1):
        for k in range(PROBES):
            place = _places(hashes[alive], q, k, 8 * len(data)) if len(alive) else alive
            alive = alive[(data[place >> 3] >> (place & 7).astype(np.uint8)) & 1 > 0]
        if not len(alive):
            break
        out[alive] = q
    return out


def smoothed(alone, pair, before):
    """P(w | v) from P(w), c(vw) and c(v); behind a word never seen, P(w)."""
    a = np.maximum(before, 1.0) ** FOLLOWERS
    return (np.minimum(pair, before) + a * alone) / (before + a)


def score(docs: DataFrame, folds: int = 7, fold: int = 2, bits_per_event: int = 12, doc: str = "doc_id", text: str = "text") -> DataFrame:
    """One row for each row of ``docs``: doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score.

    Training rows are those whose crc32 of the id as text, modulo ``folds``, isn't ``fold`` (a null id counts as 0).
    A null or empty text has one token, the end. Without training rows all counts are 0. Rows of one id are texts
    of their own, and equal rows get equal scores; a very long text is one row of its block, read in pieces; an empty
    table gives no rows; columns of other names, or of the results' names, are not read.
    """
    spark = docs.sparkSession
    parts, read = scratch.partitions(docs, text, 2 * RANGE)
    bits = min(BITS - LOW, max(1, (2 * parts - 1).bit_length()))
    rows = docs.select(F.col(doc).cast("long").alias("doc_id"), langid.held_out(F.col(doc), folds, fold).alias("held_out"), F.coalesce(F.col(text).cast("string"), F.lit("")).alias("text"))

    blocks = max(parts, -(-read // BLOCK))
    placed = rows.withColumn("block", F.pmod(F.xxhash64("doc_id", "text"), F.lit(blocks)).cast("int")).repartition(parts, "block")

    @scratch.tidy
    def gather(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Each block's words and grams with their counts in training texts (0 of those in other texts alone)."""

        def summed(held):
            return [_added(*zip(*held[ONE], strict=True)) if held[ONE] else _added([], []), _summed(*zip(*held[MORE], strict=True)) if held[MORE] else _summed([], [])]

        def done(block, held):
            (h, c), (g, n) = summed(held)
            at, to = _ranges(h, bits), _ranges(g, bits, BITS)
            edges = enumerate(zip(at[:-1], at[1:], to[:-1], to[1:], strict=True))
            return _rows([(k, block, _question(h[a:b], g[x:y], bits, c[a:b], n[x:y])) for k, (a, b, x, y) in edges if b > a or y > x])

        last, held, size, most = None, ([], []), 0, 3 * HELD
        for batch in batches:
            names = batch.column(batch.schema.get_field_index("block")).to_numpy()
            edge = np.flatnonzero(np.diff(names)) + 1
            for a, b in zip([0, *edge], [*edge, len(names)], strict=True):
                if a == b:
                    continue
                if last is not None and names[a] != last:
                    yield done(last, held)
                    held, size, most = ([], []), 0, 3 * HELD
                last, part = int(names[a]), batch.slice(a, b - a)
                out = part.column(part.schema.get_field_index("held_out"))
                for learn, own in ((1, part.filter(pc.invert(out))), (0, part.filter(out))):
                    for _, _, words, first in tokens(own.column(own.schema.get_field_index("text"))):
                        for x, y in zip(held, (words, _grams(words, first)), strict=True):
                            keys, n = np.unique(y, return_counts=True)
                            x.append((keys, n * learn))
                            size += len(keys)
                        if size > most:
                            held = tuple([x] for x in summed(held))
                            size = sum(len(x[0][0]) for x in held)
                            most = max(3 * HELD, 2 * size)
        if last is not None:
            yield done(last, held)

    @scratch.tidy
    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """A range's counts over all blocks, its segment, and the answer to each block, by probes of the segment."""

        def done(k, asked):
            each = [(block, *_asked(blob, bits, k)) for block, blob in asked]
            h, c = _added([x[1] for x in each], [x[2] for x in each])
            g, n = _summed([x[3] for x in each], [x[4] for x in each])
            own = segment(g[n > 0], n[n > 0], bits_per_event)
            yield _rows([(-1, k, np.array([c.sum(), (c > 0).sum()], "<i8").tobytes())])
            at = 0
            while at < len(each):
                end, size = at, 0
                while end < len(each) and size < HELD // 4:
                    size += len(each[end][3])
                    end += 1
                level, place, rows = levels(own, np.concatenate([x[3] for x in each[at:end]])), 0, []
                for block, words, _, grams, _ in each[at:end]:
                    got = c[np.searchsorted(h, words)]
                    rows.append((block, k, level[place : place + len(grams)].tobytes() + got.astype("<u4" if got.max(initial=0) < 1 << 32 else "<u8").tobytes()))
                    place += len(grams)
                yield _rows(rows)
                at = end

        last, asked = None, []
        for batch in batches:
            for k, block, blob in zip(*(batch.column(i).to_pylist() for i in range(3)), strict=True):
                if k != last and asked:
                    yield from done(last, asked)
                    asked = []
                last = k
                asked.append((block, blob))
        if asked:
            yield from done(last, asked)

    asked = placed.sortWithinPartitions("block").mapInArrow(gather, "bucket int, block int, blob binary")
    answers = asked.repartition(parts, "bucket").sortWithinPartitions("bucket").mapInArrow(add, "block int, part int, blob binary")
    answers = scratch.stored(answers, "answers")
    scratch.sweep(spark)
    stats = sum((np.frombuffer(r["blob"], "<i8") for r in answers.where("block < 0").select("blob").collect()), np.zeros(2, np.int64))
    total, distinct = (int(x) for x in stats)
    answers = answers.where("block >= 0")

    schema = pa.schema([("doc_id", pa.int64()), ("held_out", pa.bool_()), ("n_tokens", pa.int64()), ("n_known", pa.int64()), ("train_tokens", pa.int64()), ("base_score", pa.float64()), ("score", pa.float64())])
    floor = np.log10(total + distinct + 1) if total + distinct else 0.0

    def rate(left: pa.Table, right: pa.Table) -> pa.Table:
        if not left.num_rows:
            return pa.Table.from_pylist([], schema=schema)
        rows = list(tokens(left.column("text").combine_chunks()))
        h = textscan.distinct(np.concatenate([textscan.distinct(words) for _, _, words, _ in rows]))
        g = textscan.distinct(np.concatenate([textscan.distinct(_grams(words, first)) for _, _, words, first in rows]))
        of_word, of_gram = textscan.Index(h, 64), textscan.Index(g, BITS)
        at, to = _ranges(h, bits), _ranges(g, bits, BITS)
        c, level = np.zeros(len(h)), np.zeros(len(g), np.uint8)
        for k, blob in zip(right.column("part").to_pylist(), right.column("blob").to_pylist(), strict=True):
            n, m = at[k + 1] - at[k], to[k + 1] - to[k]
            level[to[k] : to[k + 1]] = np.frombuffer(blob, np.uint8, m)
            if n:
                c[at[k] : at[k + 1]] = np.frombuffer(blob, f"<u{(len(blob) - m) // n}", offset=m)
        exact, out = np.log10(c + 1), [[], [], [], []]
        for _, _, words, first in rows:
            own, start = of_word.places(words), first[:-1]
            pair = level[of_gram.places(_grams(words, first))]
            prior = np.concatenate(([0.0], c[own[:-1]]))
            prior[start] = c[own[first[1:] - 1]]  # as many starts as ends
            p = smoothed((c[own] + 1) / (total + distinct + 1), MIDDLE[pair], prior)
            n = np.diff(first)
            for x, y in zip(out, (n, np.add.reduceat((c[own] > 0).astype(np.int64), start), np.add.reduceat(exact[own], start) - n * floor, np.add.reduceat(np.log10(p), start)), strict=True):
                x.append(y)
        n, known, base, model_score = (np.concatenate(x) for x in out)
        return pa.Table.from_arrays([left.column("doc_id").combine_chunks(), left.column("held_out").combine_chunks(), pa.array(n), pa.array(known), pa.array(np.full(len(n), total)), pa.array(base), pa.array(model_score)], schema=schema)

    return placed.groupBy("block").cogroup(answers.groupBy("block")).applyInArrow(rate, "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double")
