"""Token ids of whole texts by a public tokenizer file, with each word given to the library once.

A tokenizer of the kind *split at white space, then words and signs apart* gives a text the ids of its
white-space chunks, one after another. So a worker keeps the ids of the chunks it has seen (up to ``CACHE``
of them, then it starts anew) and asks the library for new ones only. Some texts at once are cut into chunks, numbered
and put together again as arrays, so Python sees each different chunk of theirs once. Letters go to the library's model
at once, the signs behind them to the library once for each run of signs; all other chunks take the library's whole
way. ``plain_model`` says whether a file is of that kind; for any other file the library encodes whole texts.
"""

from __future__ import annotations

import json
import os
import string
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

CACHE = 500_000
#: Texts that are cut and put together at once.
ROWS = 1024
#: Letters that are their own lower case and composed form (fixed values).
LETTERS = frozenset("abcdefghijklmnopqrstuvwxyzßàáâãäåæçèéêëìíîïðñòóôõöøùúûüýþÿ")
#: Bytes that are signs, neither letters nor digits nor white space: behind letters, a run of them is one piece.
SIGNS = string.punctuation.encode()

_loaded: dict[str, "Encoder"] = {}


def default_path() -> str:
    from densegraph import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def _byte_letters() -> dict[int, str]:
    """The byte-level alphabet: printable bytes stand for themselves, the others for code points from 256 on."""
    own = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    rest = [b for b in range(256) if b not in own]
    return {b: chr(b) for b in own} | {b: chr(256 + k) for k, b in enumerate(rest)}


def _bytes(chunks: pa.LargeStringArray) -> list[bytes]:
    """The chunks, which have no space in them: they are joined and split, quicker than to make each a Python string."""
    if not len(chunks):
        return []
    ended = pc.binary_join_element_wise(chunks, *(pa.scalar(x, pa.large_string()) for x in ("", " ")))
    _, offsets, data = ended.buffers()
    return data.slice(0, int(np.frombuffer(offsets, np.int64)[len(ended)])).to_pybytes().split(b" ")[:-1]


class Encoder:
    """``ids(text)`` is what the library's ``encode(text, add_special_tokens=False).ids`` is."""

    def __init__(self, path: str):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.tokenizer, self.seen = Tokenizer.from_file(path), {}
        with open(path, encoding="utf-8") as f:
            self.plain_model = self._plain(json.load(f))
        self.model, self.alphabet = self.tokenizer.model, _byte_letters()
        self.signs: dict[bytes, bytes] = {b"": b""}

    @staticmethod
    def _plain(spec: dict) -> bool:
        steps = (spec.get("normalizer") or {}).get("normalizers", [])
        cut = (spec.get("pre_tokenizer") or {}).get("pretokenizers", [])
        return (
            spec["model"]["type"] == "BPE"
            and spec["model"].get("end_of_word_suffix") == "</w>"
            and [x["type"] for x in steps] == ["NFC", "Replace", "Lowercase"]
            and [x["type"] for x in cut] == ["Split", "ByteLevel"]
            and cut[0]["behavior"] == "Removed"
            and r"[\p{L}]+" in cut[0]["pattern"]["Regex"]
            and not any(any(c.isspace() for c in x["content"]) for x in spec["added_tokens"])
        )

    def _whole(self, text: str) -> bytes:
        return array("I", self.tokenizer.encode(text, add_special_tokens=False).ids).tobytes()

    def _word(self, word: str) -> bytes:
        if not word.isascii():
            word = "".join(self.alphabet[b] for b in word.encode())
        return array("I", [x.id for x in self.model.tokenize(word)]).tobytes()

    def _signs(self, tail: bytes) -> bytes:
        if (got := self.signs.get(tail)) is None:
            got = self._whole(tail.decode())
            if len(tail) <= 8 and len(self.signs) < CACHE:
                self.signs[tail] = got
        return got

    def _chunk(self, chunk: bytes) -> bytes:
        """Ids of a chunk, which may end in signs after its letters. Bytes that are all ASCII letters are told without
        making characters of them."""
        low = chunk.lower()
        body, tail = low, b""
        if not low.isalpha():
            body = low.rstrip(SIGNS)
            tail = low[len(body) :]
            if not body.isalpha():
                text = body.decode().lower()
                if not text or not LETTERS.issuperset(text):
                    return self._whole(chunk.decode())
                body = text.encode()
        if (got := self.seen.get(body)) is None:
            got = self._word(body.decode())
            if len(body) <= 64:
                self.seen[body] = got
        return got + self._signs(tail) if tail else got

    def _known(self, chunks: list[bytes]) -> list[bytes]:
        """Ids of each chunk, as bytes."""
        seen = self.seen
        out = list(map(seen.get, chunks))
        if None in out:
            if len(seen) >= CACHE:
                seen.clear()
            for k, got in enumerate(out):
                if got is None and (got := seen.get(chunk := chunks[k])) is None:
                    got = self._chunk(chunk)
                    if len(chunk) <= 64:
                        seen[chunk] = got
                out[k] = got
        return out

    def ids(self, text: str | None) -> np.ndarray:
        """Ids as unsigned 32-bit numbers; a null or empty text has none."""
        if not text:
            return np.zeros(0, np.uint32)
        if not self.plain_model:
            return np.frombuffer(self._whole(text), np.uint32)
        # of bytes, at ASCII white space only: what else is white space, the library knows
        return np.frombuffer(b"".join(self._known(text.encode().split())), np.uint32)

    def many(self, texts: pa.Array) -> list[np.ndarray]:
        """``ids`` of each text."""
        if not self.plain_model:
            return list(map(self.ids, texts.to_pylist()))
        chunks = pc.ascii_split_whitespace(texts.cast(pa.large_string()).fill_null(""))
        each = chunks.flatten().dictionary_encode()
        known = self._known(_bytes(each.dictionary))
        pool, size = np.frombuffer(b"".join(known), np.uint32), np.fromiter(map(len, known), np.int64, len(known)) // 4
        own = each.indices.to_numpy()
        n = size[own]
        ends = np.append(0, np.cumsum(n))
        out = pool[np.repeat((np.cumsum(size) - size)[own] - ends[:-1], n) + np.arange(ends[-1])]
        at = ends[chunks.offsets.to_numpy()]
        return [out[i:j] for i, j in zip(at[:-1].tolist(), at[1:].tolist(), strict=True)]


def forget() -> None:
    """Drop all encoders."""
    _loaded.clear()


def encoder(path: str) -> Encoder:
    """One for each worker process and file."""
    if path not in _loaded:
        _loaded[path] = Encoder(path)
    return _loaded[path]


def encoded(batches: Iterator[pa.RecordBatch], path: str, end_id: int) -> Iterator[tuple[int | None, np.ndarray]]:
    """(first column, ids of the second with ``end_id`` behind them) of each row."""
    enc, end = encoder(path), np.array([end_id], np.uint32)
    for batch in batches:
        for k in range(0, batch.num_rows, ROWS):
            part = batch.slice(k, ROWS)
            for i, got in zip(part.column(0).to_pylist(), enc.many(part.column(1)), strict=True):
                yield i, np.concatenate((got, end))
