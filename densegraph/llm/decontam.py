"""Benchmark decontamination: one Aho-Corasick automaton over the normalised test items.

An item's windows are its runs of ``window`` words (all its words, if it has fewer), joined by single spaces and
set between spaces, so that only whole words match. Texts are normalised alike and scanned once; matches are
mapped back to words and to bytes of the original text.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import scratch, textscan

#: ASCII signs and white space separate words; A-Z become a-z; digits, letters and all beyond ASCII are words.
_TABLE = bytearray(textscan.FOLD_BYTES)
for _b in [*range(0x00, 0x30), *range(0x3A, 0x41), *range(0x5B, 0x61), *range(0x7B, 0x80)]:
    _TABLE[_b] = 0x20
TABLE = bytes(_TABLE)
SEPARATOR = np.frombuffer(TABLE, np.uint8) == 0x20
#: Bytes of windows in one automaton (some hundred bytes of memory for each in a worker); a larger benchmark is
#: scanned for in several passes over the texts, one automaton each.
BLOCK = 4 << 20

SCHEMA = "doc_id long, n_words long, n_hit long, items array<string>, spans array<struct<start:long,end:long>>"
_RUN = pa.struct([("first", pa.int64()), ("last", pa.int64()), ("start", pa.int64()), ("end", pa.int64())])
_FOUND = pa.schema([("doc_id", pa.int64()), ("tag", pa.int64()), ("n_words", pa.int64()), ("items", pa.list_(pa.string())), ("runs", pa.list_(_RUN))])
_FOUND_SQL = "doc_id long, tag long, n_words long, items array<string>, runs array<struct<first:long,last:long,start:long,end:long>>"


def normalised(text: str | None) -> list[bytes]:
    """The words of a text; of a null, none."""
    return text.encode().translate(TABLE).split() if text else []


def windows(items: Iterator[tuple[object, str | None]], window: int, most: int) -> Iterator[dict[str, set[str]]]:
    """The items' windows, with the ids (as strings; a null id is an empty one) of the items that have them, in blocks
    that end once they hold ``most`` bytes. A window may be in several blocks, with an item in each."""
    out: dict[str, set[str]] = {}
    size = 0
    for i, text in items:
        words = normalised(text)
        for k in range(max(1, len(words) - window + 1) if words else 0):
            key = (b" " + b" ".join(words[k : k + window]) + b" ").decode("latin-1")
            own, name = out.setdefault(key, set()), "" if i is None else str(i)
            if name not in own:
                size += len(name) + (0 if own else len(key))
                own.add(name)
            if size >= most:
                yield out
                out, size = {}, 0
    if out:
        yield out


def _automaton(found: dict[str, set[str]]):
    import ahocorasick

    a = ahocorasick.Automaton()
    for key, ids in found.items():
        a.add_word(key, (len(key) - 1, tuple(sorted(ids))))
    a.make_automaton()
    return a


def scan(text: str | None, automaton) -> tuple[int, list[tuple[int, int]], set[str]]:
    """Number of words, runs of hit words (first, last + 1), and the items that have windows in the text."""
    words = normalised(text)
    if not words or automaton is None:
        return len(words), [], set()
    line = (b" " + b" ".join(words) + b" ").decode("latin-1")
    runs, ids, ends = [], set(), None
    for end, (size, own) in automaton.iter(line):
        if ends is None:
            ends = np.flatnonzero(np.frombuffer(line.encode("latin-1"), np.uint8) == 0x20)
        ids.update(own)
        runs.append((int(np.searchsorted(ends, end - size)), int(np.searchsorted(ends, end))))
    merged: list[tuple[int, int]] = []
    for a, b in sorted(runs):
        if merged and a <= merged[-1][1]:
            merged[-1] = (merged[-1][0], max(b, merged[-1][1]))
        else:
            merged.append((a, b))
    return len(words), merged, ids


def decontaminate(docs: DataFrame, items: DataFrame, window: int = 10, doc: str = "doc_id", text: str = "text", item: str = "item_id", item_text: str = "text") -> DataFrame:
    """One row for each document: doc_id, n_words, n_hit (words inside any window's occurrence), items (ids with
    occurring windows, sorted as strings), spans (runs of hit words, as bytes start..end-1 of the original text).

    A null or empty text has no words and no hits; an item without words has no window; repeated rows are documents of
    their own, repeated items count once; an empty table gives no row, and an empty benchmark no hit. Long texts are
    scanned whole, and other columns, whatever their names, aren't read. The driver reads the benchmark a partition at
    a time and holds one block of ``BLOCK`` bytes of windows; each block is broadcast for a pass of its own, and its
    hits, of the documents that have any, are written to a table. So neither the driver, a worker nor a broadcast
    grows with the benchmark.
    """
    rows = docs.select(F.col(doc).cast("long").alias("doc_id"), F.col(text).cast("string").alias("text"))
    rows = rows.withColumn("tag", F.xxhash64("text"))
    source = items.select(F.col(item).cast("string").alias("item"), F.col(item_text).cast("string").alias("text")).where(F.col("text").isNotNull())
    blocks = windows(((r["item"], r["text"]) for r in source.toLocalIterator()), window, BLOCK)
    now, earlier = next(blocks, {}), None
    for after in blocks:
        hits = scratch.stored(_hits(rows, now).where(F.size("runs") > 0).distinct(), "hits")
        earlier, now = hits if earlier is None else earlier.union(hits), after
    found = _hits(rows, now)
    if earlier is not None:
        # rows of one id and text have equal hits
        more = earlier.groupBy("doc_id", "tag").agg(F.array_distinct(F.flatten(F.collect_list("items"))).alias("i"), F.flatten(F.collect_list("runs")).alias("r"))
        more = more.select(F.col("doc_id").alias("d"), F.col("tag").alias("t"), "i", "r")
        both = lambda a, b: F.concat(a, F.coalesce(b, F.array().cast(dict(found.dtypes)[a])))
        found = found.join(more, F.col("doc_id").eqNullSafe(F.col("d")) & F.col("tag").eqNullSafe(F.col("t")), "left")
        found = found.select("doc_id", "tag", "n_words", F.array_sort(F.array_distinct(both("items", "i"))).alias("items"), F.array_sort(both("runs", "r")).alias("runs"))
    # runs, by their first words: those that meet or overlap become one
    one = F.aggregate(
        "runs",
        F.array().cast("array<struct<first:long,last:long,start:long,end:long>>"),
        lambda out, x: F.when((F.size(out) > 0) & (F.element_at(out, -1).last >= x.first), F.concat(F.slice(out, 1, F.size(out) - 1), F.array(_joined(F.element_at(out, -1), x)))).otherwise(F.concat(out, F.array(x))),
    ) if earlier is not None else F.col("runs")
    found = found.withColumn("runs", one)
    n_hit = F.aggregate("runs", F.lit(0).cast("long"), lambda n, x: n + x.last - x.first)
    return found.select("doc_id", "n_words", n_hit.alias("n_hit"), "items", F.transform("runs", lambda x: F.struct(x.start.alias("start"), x.end.alias("end"))).alias("spans"))


def _joined(a, b):
    return F.struct(a.first.alias("first"), F.greatest(a.last, b.last).alias("last"), a.start.alias("start"), F.greatest(a.end, b.end).alias("end"))


def _hits(rows: DataFrame, block: dict[str, set[str]]) -> DataFrame:
    """(doc_id, tag, n_words, items, runs) of every row, by one block of windows; runs by words and by bytes."""
    shared = rows.sparkSession.sparkContext.broadcast(block)

    @scratch.tidy
    def find(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        machine = _automaton(shared.value) if shared.value else None
        for batch in batches:
            for k in range(0, batch.num_rows, 512):
                part, out = batch.slice(k, 512), []
                for i, text, tag in zip(*(c.to_pylist() for c in part.columns), strict=True):
                    n, runs, ids = scan(text, machine)
                    out.append((i, tag, n, sorted(ids), _places(text, runs)))
                yield pa.RecordBatch.from_arrays([pa.array(x, f.type) for x, f in zip(zip(*out, strict=True), _FOUND, strict=True)], schema=_FOUND)

    return rows.select("doc_id", "text", "tag").mapInArrow(find, _FOUND_SQL)


def _places(text: str | None, runs: list[tuple[int, int]]) -> list[dict[str, int]]:
    """Runs of words with their byte ranges in the original text."""
    if not runs:
        return []
    raw = np.frombuffer(text.encode(), np.uint8)
    starts, ends, _ = textscan.spans(raw, np.array([0, len(raw)]), SEPARATOR)
    return [{"first": a, "last": b, "start": int(starts[a]), "end": int(ends[b - 1])} for a, b in runs]


def digest(items: list[str]) -> str:
    """SHA-256 of the ids, comma-joined, in lower-case hex."""
    return hashlib.sha256(",".join(items).encode()).hexdigest()
