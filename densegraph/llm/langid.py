"""Language identification by known words first, and shorter and shorter character n-grams for unseen ones.

A word that training has seen scores its log frequency in each language. An unseen word scores, from each of its
letters on, the longest n-gram (5 down to 1 letters) that training has seen, and counts their mean, as one word.
The mean over a text's words gives each language's share by a softmax.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import scratch
from .textscan import U64, _powers, mix

ORDERS = (5, 4, 3, 2, 1)
PIECE = 1 << 17
_letters: list[np.ndarray] = []


def letters() -> np.ndarray:
    """Which code points are letters."""
    if not _letters:
        _letters.append(np.fromiter((chr(c).isalpha() for c in range(0x110000)), bool, 0x110000))
    return _letters[0]


def _pieces(text: str) -> Iterator[str]:
    """A text in parts of about ``PIECE`` characters, cut behind words."""
    at = 0
    while at < len(text):
        end = min(len(text), at + PIECE)
        while end < len(text) and text[end].isalpha():
            end += 1
        yield text[at:end]
        at = end


def _points(text: str) -> np.ndarray:
    return np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)


def _words(points: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends of the runs of letters."""
    edge = np.diff(np.concatenate(([0], letters()[points].astype(np.int8), [0])))
    return np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)


def _sums(points: np.ndarray) -> np.ndarray:
    up, _ = _powers(len(points) + 1)
    out = np.zeros(len(points) + 1, U64)
    np.cumsum(mix(points.astype(U64) + U64(1)) * up[:-1], out=out[1:])
    return out


def _hashes(sums: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    _, down = _powers(len(sums))
    return mix((sums[end] - sums[start]) * down[start])


def _hash(text: str) -> int:
    p = _points(text)
    return int(_hashes(_sums(p), np.array([0]), np.array([len(p)]))[0])


_COUNTS = pa.schema([("kind", pa.int32()), ("lang", pa.int32()), ("key", pa.int64()), ("n", pa.int64())])


def _entries(points: np.ndarray) -> Iterator[tuple[int, np.ndarray]]:
    """(kind, hashes) of all words (kind 0) and of all n-grams in them (kind n)."""
    start, end = _words(points)
    sums, size = _sums(points), end - start
    yield 0, _hashes(sums, start, end)
    place = np.arange(int(size.sum())) - np.repeat(np.cumsum(size) - size, size) + np.repeat(start, size)
    stop = np.repeat(end, size)
    for k in ORDERS:
        own = place[place + k <= stop]
        yield k, _hashes(sums, own, own + k)


@scratch.tidy
def _counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Counts of the hashed words and n-grams of (lang, text), lang being a number."""
    for batch in batches:
        found: dict[tuple[int, int], list[np.ndarray]] = {}
        for lang, text in zip(*(batch.column(i).to_pylist() for i in range(2)), strict=True):
            for piece in _pieces(text.lower()):
                for kind, keys in _entries(_points(piece)):
                    found.setdefault((kind, lang), []).append(keys)
        for (kind, lang), keys in found.items():
            key, n = np.unique(np.concatenate(keys), return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(key), kind, np.int32)), pa.array(np.full(len(key), lang, np.int32)), pa.array(key.view(np.int64)), pa.array(n.astype(np.int64))], schema=_COUNTS)


class Model:
    """Tables of hashed words (kind 0) and n-grams, each with a row of log frequencies by language."""

    def __init__(self, langs: list[str], kind: np.ndarray, lang: np.ndarray, key: np.ndarray, n: np.ndarray):
        """``lang`` gives numbers in ``langs``; a language without entries is none of the model's."""
        seen = np.unique(lang)
        self.langs = [langs[k] for k in seen]
        self.keys, self.scores = {}, {}
        for k in (0, *ORDERS):
            own = kind == k
            keys, row = np.unique(key[own].view(U64), return_inverse=True)
            table = np.zeros((len(keys), len(self.langs)))
            np.add.at(table, (row, np.searchsorted(seen, lang[own])), n[own])
            total = table.sum(axis=0) + 0.5 * len(keys)
            self.keys[k], self.scores[k] = keys, np.log((table + 0.5) / np.maximum(total, 1)).astype(np.float32)

    def find(self, kind: int, hashes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Rows of the hashes in the table, and which of them are there."""
        keys = self.keys[kind]
        if not len(keys):
            return np.zeros(len(hashes), int), np.zeros(len(hashes), bool)
        k = np.minimum(np.searchsorted(keys, hashes), len(keys) - 1)
        return k, keys[k] == hashes

    def evidence(self, text: str) -> tuple[int, np.ndarray]:
        """Number of words, and the sum of log frequencies by language."""
        count, total = 0, np.zeros(len(self.langs))
        for piece in _pieces(text.lower()):
            n, sums = self._piece(_points(piece), np.array([0]))
            count, total = count + int(n[0]), total + sums[0]
        return count, total

    def _piece(self, points: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The same for several texts that start ``at`` these places, with no letter between them."""
        n = len(at)
        start, end = _words(points)
        owner = np.searchsorted(at, start, "right") - 1
        sums, total = _sums(points), np.zeros((n, len(self.langs)))
        row, known = self.find(0, _hashes(sums, start, end))
        add = lambda own, values, weight: [total.__setitem__((slice(None), j), total[:, j] + np.bincount(own, values[:, j] * weight, n)) for j in range(total.shape[1])]
        add(owner[known], self.scores[0][row[known]], 1.0)
        s, e, o = start[~known], end[~known], owner[~known]
        size = e - s
        if len(s):
            which = np.repeat(np.arange(len(s)), size)
            place = np.arange(len(which)) - np.repeat(np.cumsum(size) - size, size) + s[which]
            for k in ORDERS:
                fits = np.flatnonzero(place + k <= e[which])
                row, found = self.find(k, _hashes(sums, place[fits], place[fits] + k))
                own = fits[found]
                add(o[which[own]], self.scores[k][row[found]], 1.0 / size[which[own]])
                keep = np.ones(len(which), bool)
                keep[own] = False
                which, place = which[keep], place[keep]
        return np.bincount(owner, minlength=n), total


def held_out(doc: Column, folds: int, fold: int) -> Column:
    """Whether crc32 of the id as text leaves ``fold``; a null id counts as 0."""
    return F.coalesce(F.crc32(doc.cast("string").cast("binary")), F.lit(0)) % folds == fold


def train(labelled: DataFrame, max_rows: int = 6000, text: str = "text", lang: str = "lang") -> Model:
    """A model of the languages of ``labelled``.

    Counted are about ``max_rows`` labelled rows, those with the least hashes of their texts (a classifier may be
    fitted on a bounded sample); every word and n-gram of theirs is an entry, hashed to 64 bits, so the sample alone
    bounds what comes to the driver and is broadcast. Rows without text or language are left out; equal rows are
    taken or left together; an empty table gives a model without languages. Other columns are never read.
    """
    rows = labelled.select(F.col(lang).cast("string").alias("lang"), F.col(text).cast("string").alias("text")).dropna()
    sizes = {r["lang"]: r["n"] for r in rows.groupBy("lang").agg(F.count("*").alias("n")).collect()}
    langs, share = sorted(sizes), min(1.0, max_rows / max(1, sum(sizes.values())))
    rows = rows.where(F.pmod(F.xxhash64(F.lit("sample"), "text"), F.lit(1 << 30)) < int(share * (1 << 30)))
    number = rows.sparkSession.createDataFrame(list(zip(langs, range(len(langs)), strict=True)), "lang string, k int")
    counts = rows.join(F.broadcast(number), "lang").select("k", "text").mapInArrow(_counted, "kind int, lang int, key long, n long")
    found = counts.groupBy("kind", "lang", "key").agg(F.sum("n").alias("n")).toArrow()
    return Model(langs, *(found.column(c).combine_chunks().to_numpy(zero_copy_only=False) for c in ("kind", "lang", "key", "n")))


def identify(docs: DataFrame, model: Model, doc: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id, lang_pred, score of each row, from its whole text alone; the score is the language's share of the mean
    evidence of a word, so it says how clear the words are and not how many.

    ``und`` with score 0 is a text that is null, has no letters, or meets a model without languages. Ties go to
    the first language in alphabetical order. Equal rows get equal results, and a very long text is read in pieces;
    an empty table gives no rows; columns of other names, or of the results' names, are not read.
    """
    shared = docs.sparkSession.sparkContext.broadcast(model)
    schema = pa.schema([("doc_id", pa.int64()), ("lang_pred", pa.string()), ("score", pa.float64())])

    @scratch.tidy
    def predict(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        for batch in batches:
            for part, texts in _groups(batch):
                low = [(t or "").lower() for t in texts]
                if len(low) == 1:
                    n, total = m.evidence(low[0])
                    n, total = np.array([n]), total[None]
                else:
                    sizes = np.array([len(t) + 1 for t in low])
                    n, total = m._piece(_points("\n".join(low) + "\n"), np.cumsum(sizes) - sizes)
                total /= np.maximum(n, 1)[:, None]
                best = total.argmax(axis=1) if m.langs else np.zeros(len(low), int)
                score = 1 / np.exp(total - total.max(axis=1, keepdims=True)).sum(axis=1) if m.langs else np.zeros(len(low))
                sure = (n > 0) & bool(m.langs)
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array([m.langs[b] if s else "und" for b, s in zip(best, sure, strict=True)]), pa.array(np.where(sure, score, 0.0))], schema=schema)

    return docs.select(F.col(doc).cast("long").alias("doc_id"), F.col(text).cast("string").alias("text")).mapInArrow(predict, "doc_id long, lang_pred string, score double")


def _groups(batch: pa.RecordBatch) -> Iterator[tuple[pa.RecordBatch, list]]:
    """Rows of a batch, up to ``PIECE`` characters together."""
    held, size, at = [], 0, 0
    for k in range(0, batch.num_rows, 256):
        for t in batch.column(1).slice(k, 256).to_pylist():
            if held and size + len(t or "") > PIECE:
                yield batch.slice(at, len(held)), held
                at, held, size = at + len(held), [], 0
            held.append(t)
            size += len(t or "")
    if held:
        yield batch.slice(at, len(held)), held
