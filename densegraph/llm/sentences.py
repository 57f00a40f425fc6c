"""Removal of repeated runs of sentences: every run of ``run`` sentences is hashed and compared over the corpus.

The first occurrence of a run (by document id, then place) stays; sentences that any later occurrence covers go.
Runs are dealt out by hash. Tasks first compare the runs of their own texts, so a passage that a third of all
documents hold costs one row a task, and ranges found there go straight to their documents.
"""

from __future__ import annotations

import itertools
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import scratch, suffix
from .suffix import NOBODY, RANGES
from .textscan import GROUP, mix

#: A sentence ends behind . ! ? and what closes it, before white space, or with the line.
END = re.compile(r"[.!?]+[\"')\]]*\s+|\n+\s*")
#: A sentence is also cut behind each word whose hash, with that of the word before it, is the least of so many words
#: to either side: equal passages get equal cuts wherever they begin. A unit has at most ``LONGEST`` words.
NEAR, LONGEST = 3, 16
WORD = re.compile(r"\S+\s*")
RUNS = 4
_RUN = ("<u8", "<u8", "<i8", "<i8", "<u4")  # two hashes, document, tag, first sentence


class _Hashes(dict):
    """64-bit hashes of words, each computed once."""

    def __missing__(self, word: str) -> int:
        if len(self) > 200_000:
            self.clear()
        self[word] = h = xxhash.xxh3_64_intdigest(word)
        return h


_hashes = _Hashes()


def _cut(texts: list[str]) -> tuple[list[np.ndarray], list[list[str]], list[np.ndarray]]:
    """Of each text: where its units end, its words in lower case, and how many of them end by each of those places.

    All texts are cut at once, as if they followed one another; the last word of each is always a cut.
    """
    size = np.array([len(t) for t in texts], np.int64)
    base = np.cumsum(size) - size
    steps, words, ends = [], [], []
    for text, at in zip(texts, base.tolist(), strict=True):
        own = WORD.findall(text)
        if own:
            steps.append(np.fromiter(map(len, own), np.int64, len(own)).cumsum() + (at + len(text) - len(text.lstrip())))
        words.append(text.lower().split())
        ends += [at + m.end() for m in END.finditer(text)]
        if text:
            ends.append(at + len(text))
    ends = np.array(ends, np.int64)
    count = np.array([len(w) for w in words], np.int64)
    before = np.cumsum(count) - count  # words of the texts before
    n = int(count.sum())
    stops, more = np.concatenate(steps) if steps else np.zeros(0, np.int64), []
    if n:
        h = np.fromiter(map(_hashes.__getitem__, itertools.chain.from_iterable(words)), np.uint64, n)
        first = before[count > 0]
        alone = h[first]
        h[1:] = mix(h[:-1] * np.uint64(0x9E3779B97F4A7C15) + h[1:])
        h[first] = alone
        last = np.zeros(n, bool)  # words that end a sentence
        k = np.minimum(np.searchsorted(stops, ends), n - 1)
        last[k[stops[k] == ends]] = True
        last[first + count[count > 0] - 1] = True
        least = np.zeros(n, bool)
        least[NEAR : n - NEAR] = True
        for k in range(1, NEAR + 1):
            below = h[k:] < h[:-k]
            least[k:] &= below
            least[:-k] &= h[:-k] < h[k:]
        for k in range(-NEAR, NEAR):  # the whole neighbourhood is of one sentence
            least[max(0, -k) : n - max(0, k)] &= ~last[max(0, k) : n - max(0, -k)]
        cut = np.flatnonzero(least | last)
        length = np.diff(cut, prepend=-1)
        long = np.flatnonzero(length > LONGEST)
        more = [stops[cut], *(stops[cut[x] - length[x] + LONGEST : cut[x] : LONGEST] for x in long)]
    ends = np.unique(np.concatenate([ends, *more]))
    passed = np.searchsorted(stops, ends, "right")
    lo, hi = np.searchsorted(ends, base, "right"), np.searchsorted(ends, base + size, "right")
    return [ends[i:j] - at for i, j, at in zip(lo, hi, base, strict=True)], words, [passed[i:j] - w for i, j, w in zip(lo, hi, before, strict=True)]


def sentences(text: str) -> list[str]:
    """The sentences of a text, cut by content, with the white space behind them; joined they are the text."""
    cuts = [0, *_cut([text])[0][0].tolist()]
    return [text[a:b] for a, b in zip(cuts, cuts[1:], strict=False)]


def _runs(texts: list[str], run: int) -> list[np.ndarray]:
    """Two 64-bit hashes of each run of sentences of each text, compared in lower case and with single spaces."""
    out = []
    for _, words, passed in zip(*_cut(texts), strict=True):
        at = [0, *passed.tolist()]
        each = [xxhash.xxh3_128_digest(" ".join(words[a:b])) for a, b in zip(at, at[1:], strict=False)]
        n = len(each) - run + 1
        out.append(np.frombuffer(b"".join(xxhash.xxh3_128_digest(b"".join(each[k : k + run])) for k in range(n)), "<u8").reshape(-1, 2) if n > 0 else np.zeros((0, 2), np.uint64))
    return out


def _together(rows: Iterator[tuple], text: int) -> Iterator[list[tuple]]:
    """Lists of up to 256 rows, ended as well by the one that brings their texts to ``GROUP`` characters."""
    held, size = [], 0
    for row in rows:
        held.append(row)
        size += len(row[text])
        if len(held) == 256 or size >= GROUP:
            yield held
            held, size = [], 0
    if held:
        yield held


def remove_repeats(docs: DataFrame, run: int = 3, doc: str = "doc_id", text: str = "text") -> DataFrame:
    """One row for each row of ``docs``: doc_id, n_sentences, n_removed, removed (maximal runs, as sentences start..end-1)
    and kept_text.

    A null text is empty; texts of fewer sentences than ``run`` stay. A null doc_id is before all others. Rows of one
    doc_id have one place in the order, so equal rows are treated alike: none is later than the other.
    """
    parts, _ = scratch.partitions(docs, text, suffix.SHARE)
    buckets = 2 * parts
    source = docs.select(F.coalesce(F.col(doc).cast("long"), F.lit(NOBODY)).alias("d"), F.coalesce(F.col(text).cast("string"), F.lit("")).alias("text"))
    source = source.select("d", F.xxhash64("text").alias("tag"), "text")

    def split(cols: list[np.ndarray]) -> tuple[list[np.ndarray], pa.RecordBatch]:
        """Firsts of each run, and the sentences of later ones, dealt out by document."""
        order, _, later = suffix._firsts(cols)
        cols = [c[order] for c in cols]
        d, tag, s = (c[later] for c in cols[2:])
        ranges = suffix._merged(d, tag, s, s.astype(np.int64) + run)
        return [c[~later] for c in cols], suffix._dealt(ranges, suffix._by_document(ranges[0], ranges[1], buckets), RANGES, suffix._RANGE)

    @scratch.tidy
    def find(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def combined(held):
            firsts, ranges = split([np.concatenate(x) for x in zip(*held, strict=True)])
            yield ranges
            yield suffix._dealt(firsts, (firsts[0] % np.uint64(buckets)).astype(np.int64), RUNS, _RUN)

        held, size = [], 0
        each = (row for batch in batches for k in range(0, batch.num_rows, 256) for row in zip(*(c.to_pylist() for c in batch.slice(k, 256).columns), strict=True))
        for rows in _together(each, 2):
            for (d, tag, _), h in zip(rows, _runs([r[2] for r in rows], run), strict=True):
                held.append([h[:, 0], h[:, 1], np.full(len(h), d, np.int64), np.full(len(h), tag, np.int64), np.arange(len(h), dtype=np.uint32)])
                size += len(h)
            if size >= suffix.FLUSH:
                yield from combined(held)
                held, size = [], 0
        if held:
            yield from combined(held)

    @scratch.tidy
    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for bucket, got in suffix._buckets(batches):
            for blob in got.get(RANGES, []):
                yield pa.RecordBatch.from_arrays([pa.array([bucket], pa.int32()), pa.array([RANGES], pa.int32()), pa.array([blob], pa.binary())], schema=suffix._OUT)
            yield split(suffix._columns(got.get(RUNS, []), _RUN))[1]

    found = source.mapInArrow(find, suffix._SQL).repartition(parts, "bucket").sortWithinPartitions("bucket").mapInArrow(compare, suffix._SQL)
    kinds = [("doc_id", pa.int64()), ("n_sentences", pa.int64()), ("n_removed", pa.int64()), ("removed", pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))), ("kept_text", pa.string())]

    @scratch.tidy
    def remove(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows in _together(suffix.with_ranges(batches), 1):
            out = []
            for (d, text, _, spans), cuts in zip(rows, _cut([r[1] for r in rows])[0], strict=True):
                n, kept = len(cuts), text
                if spans:
                    cuts = [0, *cuts.tolist()]
                    kept = "".join(text[cuts[a] : cuts[b]] for a, b in zip([0, *(b for _, b in spans)], [*(a for a, _ in spans), n], strict=True))
                out.append((None if d == NOBODY else d, n, sum(b - a for a, b in spans), [{"start": a, "end": b} for a, b in spans], kept))
            yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, (_, t) in zip(zip(*out, strict=True), kinds, strict=True)], schema=pa.schema(kinds))

    return suffix.with_texts(found, source, parts, buckets).mapInArrow(remove, "doc_id long, n_sentences long, n_removed long, removed array<struct<start:long,end:long>>, kept_text string")
