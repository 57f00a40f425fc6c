"""Texts of an Arrow batch as one byte array: words and their hashes for all documents at once.

The loops are numpy's. A batch is cut into groups of documents of about ``GROUP`` bytes, and a longer document
into pieces at white space, so memory doesn't follow a document's length (other than eight bytes a word).
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

GROUP = 1 << 19
U64 = np.uint64

#: A space and the control characters from tab to carriage return end a word.
SPACE = np.zeros(256, bool)
SPACE[[0x20, *range(0x09, 0x0E)]] = True
#: A-Z become a-z, the rest stays.
FOLD = np.arange(256, dtype=np.uint8)
FOLD[0x41:0x5B] += 32
FOLD_BYTES = FOLD.tobytes()

_BASE = 0x9E3779B97F4A7C15
_INVERSE = pow(_BASE, -1, 1 << 64)
#: A random 64-bit number for each byte value.
_VALUE = np.random.default_rng(20240229).integers(1, 1 << 63, 256, dtype=np.int64).astype(U64) * U64(2) + U64(1)
_power = {"up": np.ones(1, U64), "down": np.ones(1, U64)}


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers 0 to n-1 of the base and of its inverse, modulo 2**64."""
    if len(_power["up"]) < n:
        for k, x in (("up", _BASE), ("down", _INVERSE)):
            a = np.full(n, x, U64)
            a[0] = 1
            _power[k] = np.multiply.accumulate(a)
    return _power["up"][:n], _power["down"][:n]


def forget() -> None:
    """Drop the tables of powers."""
    _power.update(up=np.ones(1, U64), down=np.ones(1, U64))


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit numbers that spreads each bit over all."""
    x = x ^ (x >> U64(30))
    x *= U64(0xBF58476D1CE4E5B9)
    x ^= x >> U64(27)
    x *= U64(0x94D049BB133111EB)
    x ^= x >> U64(31)
    return x


def prefix_hash(buf: np.ndarray, fold: np.ndarray | None = None) -> np.ndarray:
    """Sums of the weighted bytes before each place; ``range_hash`` reads the hash of any range from them."""
    up, _ = _powers(len(buf) + 1)
    out = np.zeros(len(buf) + 1, U64)
    np.cumsum((_VALUE if fold is None else _VALUE[fold])[buf] * up[: len(buf)], out=out[1:])
    return out


def range_hash(sums: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """Hashes of bytes start..end-1: equal content gives equal hashes wherever it stands."""
    _, down = _powers(len(sums))
    return mix((sums[end] - sums[start]) * down[start])


def distinct(x: np.ndarray) -> np.ndarray:
    """The different values, ascending; by a sort, since a hash table of millions misses every cache."""
    x = np.sort(x)
    return x[np.concatenate(([True], x[1:] != x[:-1]))] if len(x) else x


def order(x: np.ndarray, bits: int) -> np.ndarray:
    """The places of ascending values below 2**bits: places are packed behind the values' leading bits and sorted with
    them, which is faster than sorting by index; values that agree in those bits and differ behind are rare."""
    room = max(1, len(x).bit_length())
    keep = min(bits, 64 - room)
    key = np.sort((x >> U64(bits - keep) << U64(room)) | np.arange(len(x), dtype=U64)) if keep else x
    out = (key & U64((1 << room) - 1)).astype(np.int64)
    y = x[out]
    return out if (y[1:] >= y[:-1]).all() else np.argsort(x, kind="stable")


class Index:
    """Finds hashes of ``bits`` bits in ascending ones: from where their leading bits begin, steps to the right."""

    def __init__(self, keys: np.ndarray, bits: int):
        self.keys, self.bits = keys, bits
        self.shift = U64(bits - min(bits, 20, max(1, len(keys).bit_length())))
        counts = np.bincount((keys >> self.shift).astype(np.int64), minlength=1 << (bits - int(self.shift)))
        self.first = np.concatenate(([0], np.cumsum(counts)))

    def places(self, x: np.ndarray) -> np.ndarray:
        """Where each value stands, or would stand (of one above all, the last place)."""
        by = order(x, self.bits)
        y = x[by]
        at, most = self.first[(y >> self.shift).astype(np.int64)], len(self.keys) - 1
        at = np.minimum(at, most)
        low = np.flatnonzero((self.keys[at] < y) & (at < most))
        while len(low):
            at[low] += 1
            low = low[(self.keys[at[low]] < y[low]) & (at[low] < most)]
        out = np.empty(len(x), np.int64)
        out[by] = at
        return out


def texts(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """UTF-8 bytes of a string column, and the n+1 places where its rows start; a null is an empty text."""
    column = pc.fill_null(column, "")
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    wide = pa.types.is_large_string(column.type)
    _, starts, data = column.buffers()
    at = np.frombuffer(starts, np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    return (np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)), at


def groups(at: np.ndarray, limit: int = GROUP) -> Iterator[tuple[int, int]]:
    """Ranges of rows of at most ``limit`` bytes together, or of one longer row."""
    i, n = 0, len(at) - 1
    while i < n:
        j = max(i + 1, int(np.searchsorted(at, at[i] + limit, "right")) - 1)
        yield i, j
        i = j


def _pieces(buf: np.ndarray, sep: np.ndarray, limit: int) -> Iterator[tuple[int, int]]:
    """Cuts of a long text at separators, so that no word is split."""
    i = 0
    while i < len(buf):
        j, step = min(len(buf), i + limit), 4096
        while j < len(buf) and not sep[buf[j - 1]]:
            more = np.flatnonzero(sep[buf[j : j + step]])
            j = j + int(more[0]) + 1 if len(more) else min(len(buf), j + step)
        yield i, j
        i = j


def spans(buf: np.ndarray, at: np.ndarray, sep: np.ndarray = SPACE) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of the words in ``buf``, and the n+1 places in that list where the rows of ``at`` start."""
    if not len(buf):
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(len(at), np.int64)
    word = ~sep[buf]
    edge = np.zeros(len(buf) + 1, bool)
    edge[at] = True
    starts = np.flatnonzero(word & np.concatenate(([True], ~word[:-1] | edge[1:-1])))
    ends = np.flatnonzero(word & np.concatenate((~word[1:] | edge[1:-1], [True]))) + 1
    return starts, ends, np.searchsorted(starts, at)


def hashed_words(column: pa.Array, fold: np.ndarray = FOLD, sep: np.ndarray = SPACE) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """For each group of rows i..j-1: i, j, the hashes of all its words, and the j-i+1 places where rows start."""
    data, at = texts(column)
    for i, j in groups(at):
        buf, own = data[at[i] : at[j]], at[i : j + 1] - at[i]
        if len(buf) <= 2 * GROUP:
            starts, ends, first = spans(buf, own, sep)
            yield i, j, range_hash(prefix_hash(buf, fold), starts, ends), first
        else:
            parts = []
            for a, b in _pieces(buf, sep, GROUP):
                starts, ends, _ = spans(buf[a:b], np.array([0, b - a]), sep)
                parts.append(range_hash(prefix_hash(buf[a:b], fold), starts, ends))
            words = np.concatenate(parts)
            yield i, j, words, np.array([0, len(words)])


def ngrams(words: np.ndarray, n: int) -> np.ndarray:
    """Hashes of all runs of n words (one for each place where a run fits)."""
    if len(words) < n:
        return np.zeros(0, U64)
    out = np.zeros(len(words) - n + 1, U64)
    for k in range(n):
        out = out * U64(_BASE) + words[k : len(words) - n + 1 + k]
    return mix(out)
