"""Codecs of edge lists: each writes segments of packed bytes and reads them back; rivals and second phases alike.

All share one shape. Sources are cut into segments of consecutive ids; a segment is coded alone in a worker and is a
row (seg, first_src, last_src, payload, nbits), so a query reads only segments whose range holds its ids, and the
size of a codec is a sum over rows. Internals follow published descriptions of each family:

``reference``  lists coded against one of the ``window`` lists before (copy bits, then gaps), in chains of at most
               ``chain`` references; gaps in zeta code.
``chunk``      chunks of ``lists`` lists in breadth-first order; gaps over the chunk's lists, equal lists once.
``merge``      ``lists`` lists merged into one ascending list with a membership flag for each list; byte gaps,
               deflated.
``k2``         a k²-tree of the segment's band of rows, level by level.
``multi``      walks over nodes: each position tells by bits which of the next and last ``reach`` positions it links
               to; what the walk doesn't reach follows as gaps.
``plain``      64 bits an edge.
"""

from __future__ import annotations

import zlib
from collections import defaultdict

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

SEGMENTS = "seg long, first_src long, last_src long, payload binary, nbits long"
_ARROW = pa.schema([("seg", pa.int64()), ("first_src", pa.int64()), ("last_src", pa.int64()), ("payload", pa.binary()), ("nbits", pa.int64())])


class BitWriter:
    def __init__(self):
        self.done: list[str] = []

    def put(self, x: int, width: int) -> None:
        if width:
            self.done.append(format(x, f"0{width}b"))

    def gamma(self, x: int) -> None:
        """x from 1."""
        b = x.bit_length()
        self.put(x, 2 * b - 1)

    def zeta(self, x: int, k: int = 3) -> None:
        """x from 1: the number of k-bit steps in unary, then the rest in that many bits."""
        h = (x.bit_length() - 1) // k
        self.put(1, h + 1)
        self.put(x - (1 << h * k), (h + 1) * k)

    def bytes(self) -> bytes:
        s = "".join(self.done)
        s += "0" * (-len(s) % 8)
        return int(s, 2).to_bytes(len(s) // 8, "big") if s else b""


class BitReader:
    def __init__(self, data: bytes):
        self.s, self.at = bin(int.from_bytes(b"\x01" + data, "big"))[3:], 0

    def get(self, width: int) -> int:
        x = int(self.s[self.at : self.at + width], 2) if width else 0
        self.at += width
        return x

    def gamma(self) -> int:
        one = self.s.index("1", self.at)
        zeros = one - self.at
        self.at = one
        return self.get(zeros + 1)

    def zeta(self, k: int = 3) -> int:
        one = self.s.index("1", self.at)
        h = one - self.at
        self.at = one + 1
        return self.get((h + 1) * k) + (1 << h * k)


def _signed(x: int) -> int:
    return 2 * x if x >= 0 else -2 * x - 1


def _unsigned(x: int) -> int:
    return x // 2 if x % 2 == 0 else -(x + 1) // 2


def _gaps(w: BitWriter, src: int, rest: list[int], code) -> None:
    w.gamma(len(rest) + 1)
    for k, d in enumerate(rest):
        code(_signed(d - src) + 1 if k == 0 else d - rest[k - 1])


def _ungaps(r: BitReader, src: int, code) -> list[int]:
    out: list[int] = []
    for k in range(r.gamma() - 1):
        out.append(src + _unsigned(code() - 1) if k == 0 else out[-1] + code())
    return out


def _sources(w: BitWriter, srcs: list[int]) -> None:
    w.gamma(len(srcs) + 1)
    for k, s in enumerate(srcs):
        w.gamma(s + 1 if k == 0 else s - srcs[k - 1])


def _unsources(r: BitReader) -> list[int]:
    out: list[int] = []
    for k in range(r.gamma() - 1):
        out.append(r.gamma() - 1 if k == 0 else out[-1] + r.gamma())
    return out


def encode_reference(lists: dict[int, list[int]], window: int = 7, chain: int = 100, **_) -> bytes:
    w, srcs = BitWriter(), sorted(lists)
    _sources(w, srcs)
    depth: list[int] = []
    for k, s in enumerate(srcs):
        own, best, shared = lists[s], 0, 1
        for back in range(1, min(window, k) + 1):
            n = len(set(lists[srcs[k - back]]) & set(own))
            if depth[k - back] < chain and n > shared:
                best, shared = back, n
        depth.append(depth[k - best] + 1 if best else 0)
        w.gamma(best + 1)
        rest = own
        if best:
            before, mine = lists[srcs[k - best]], set(own)
            w.put(int("".join("1" if d in mine else "0" for d in before), 2), len(before))
            rest = sorted(mine - set(before))
        _gaps(w, s, rest, w.zeta)
    return w.bytes()


def decode_reference(data: bytes, **_) -> dict[int, list[int]]:
    r = BitReader(data)
    srcs, out = _unsources(r), {}
    for k, s in enumerate(srcs):
        back, kept = r.gamma() - 1, []
        if back:
            before = out[srcs[k - back]]
            bits = format(r.get(len(before)), f"0{len(before)}b")
            kept = [d for d, b in zip(before, bits, strict=True) if b == "1"]
        out[s] = sorted(kept + _ungaps(r, s, r.zeta))
    return out


def encode_chunk(lists: dict[int, list[int]], group: int = 8, **_) -> bytes:
    w, srcs = BitWriter(), sorted(lists)
    _sources(w, srcs)
    for at in range(0, len(srcs), group):
        seen: list[list[int]] = []
        for s in srcs[at : at + group]:
            own = lists[s]
            if own in seen:  # equal lists of a chunk are written once
                w.gamma(seen.index(own) + 2)
                continue
            w.gamma(1)
            seen.append(own)
            last = seen[-2] if len(seen) > 1 else []
            mine = set(own)
            w.put(int("".join("1" if d in mine else "0" for d in last) or "0", 2), len(last))
            _gaps(w, s, sorted(mine - set(last)), w.gamma)
    return w.bytes()


def decode_chunk(data: bytes, group: int = 8, **_) -> dict[int, list[int]]:
    r = BitReader(data)
    srcs, out = _unsources(r), {}
    for at in range(0, len(srcs), group):
        seen: list[list[int]] = []
        for s in srcs[at : at + group]:
            k = r.gamma() - 2
            if k >= 0:
                out[s] = seen[k]
                continue
            last = seen[-1] if seen else []
            bits = format(r.get(len(last)), f"0{len(last)}b") if last else ""
            kept = [d for d, b in zip(last, bits, strict=True) if b == "1"]
            out[s] = sorted(kept + _ungaps(r, s, r.gamma))
            seen.append(out[s])
    return out


def _byte_code(x: int) -> bytes:
    out = bytearray()
    while x > 127:
        out.append(x & 127 | 128)
        x >>= 7
    out.append(x)
    return bytes(out)


def _byte_codes(data: bytes) -> list[int]:
    out, x, shift = [], 0, 0
    for b in data:
        x |= (b & 127) << shift
        shift += 7
        if b < 128:
            out.append(x)
            x, shift = 0, 0
    return out


def encode_merge(lists: dict[int, list[int]], group: int = 64, **_) -> bytes:
    """Chunks, each: its length, then deflated: sources, merged targets with a flag word each."""
    srcs, out = sorted(lists), []
    for at in range(0, len(srcs), group):
        own = srcs[at : at + group]
        members: dict[int, int] = defaultdict(int)
        for k, s in enumerate(own):
            for d in lists[s]:
                members[d] |= 1 << k
        merged = sorted(members)
        body = bytearray(_byte_code(len(own)) + _byte_code(len(merged)))
        for x in (own, merged):
            for k, v in enumerate(x):
                body += _byte_code(v if k == 0 else v - x[k - 1])
        flags = b"".join(members[d].to_bytes(-(-len(own) // 8), "little") for d in merged)
        packed = zlib.compress(_byte_code(len(body)) + bytes(body) + flags, 9)
        out.append(_byte_code(len(packed)) + packed)
    return b"".join(out)


def decode_merge(data: bytes, **_) -> dict[int, list[int]]:
    lists: dict[int, list[int]] = {}
    at = 0
    while at < len(data):
        end = at
        while data[end] > 127:
            end += 1
        n = _byte_codes(data[at : end + 1])[0]
        raw = zlib.decompress(data[end + 1 : end + 1 + n])
        at = end + 1 + n
        k = 0
        while raw[k] > 127:
            k += 1
        size = _byte_codes(raw[: k + 1])[0]
        x, flags = _byte_codes(raw[k + 1 : k + 1 + size]), raw[k + 1 + size :]
        sources, count, wide = x[0], x[1], -(-x[0] // 8)
        run = lambda v: [sum(v[: i + 1]) for i in range(len(v))]
        own, merged = run(x[2 : 2 + sources]), run(x[2 + sources : 2 + sources + count])
        for s in own:
            lists[s] = []
        for i, d in enumerate(merged):
            word = int.from_bytes(flags[i * wide : (i + 1) * wide], "little")
            for j in range(sources):
                if word >> j & 1:
                    lists[own[j]].append(d)
    return lists


def encode_k2(lists: dict[int, list[int]], k: int = 2, **_) -> bytes:
    cells = [(s, d) for s, x in lists.items() for d in x]
    top, levels = max((max(c) for c in cells), default=0), 1
    while k**levels <= top:
        levels += 1
    w = BitWriter()
    w.gamma(levels)
    blocks = {(0, 0): cells}
    for level in range(levels - 1, -1, -1):
        size, below = k**level, {}
        for (r, c), own in sorted(blocks.items()):
            inner: dict[int, list] = defaultdict(list)
            for s, d in own:
                inner[(s // size - r * k) * k + d // size - c * k].append((s, d))
            for q in range(k * k):
                w.put(1 if q in inner else 0, 1)
                if q in inner:
                    below[r * k + q // k, c * k + q % k] = inner[q]
        blocks = below
    return w.bytes()


def decode_k2(data: bytes, k: int = 2, **_) -> dict[int, list[int]]:
    r = BitReader(data)
    blocks = [(0, 0)]
    for _level in range(r.gamma()):
        blocks = sorted((a * k + q // k, b * k + q % k) for a, b in blocks for q in range(k * k) if r.get(1))
    out: dict[int, list[int]] = defaultdict(list)
    for s, d in blocks:
        out[s].append(d)
    return {s: sorted(x) for s, x in out.items()}


def encode_multi(lists: dict[int, list[int]], reach: int = 3, **_) -> bytes:
    left = {s: set(x) for s, x in lists.items()}
    walk: list[int] = []
    for s in sorted(left):
        at = s
        while left.get(at):
            walk.append(at)
            to = min(left[at])
            left[at].discard(to)
            at = to
        walk.append(at)
    full = {s: set(x) for s, x in lists.items()}
    told: dict[int, set[int]] = defaultdict(set)
    w = BitWriter()
    w.gamma(len(walk) + 1)
    for k, v in enumerate(walk):
        w.gamma(_signed(v - (walk[k - 1] if k else 0)) + 1)
        for j in range(max(0, k - reach), min(len(walk), k + reach + 1)):
            hit = j != k and walk[j] in full.get(v, ()) and walk[j] not in told[v]
            w.put(1 if hit else 0, 1) if j != k else None
            if hit:
                told[v].add(walk[j])
    rest = {s: sorted(x - told[s]) for s, x in full.items()}
    _sources(w, sorted(full))
    for s in sorted(full):
        _gaps(w, s, rest[s], w.gamma)
    return w.bytes()


def decode_multi(data: bytes, reach: int = 3, **_) -> dict[int, list[int]]:
    r = BitReader(data)
    n, walk, hits = r.gamma() - 1, [], []
    for k in range(n):
        walk.append((walk[-1] if k else 0) + _unsigned(r.gamma() - 1))
        hits += [(k, j) for j in range(max(0, k - reach), min(n, k + reach + 1)) if j != k and r.get(1)]
    out: dict[int, list[int]] = defaultdict(list)
    for k, j in hits:
        out[walk[k]].append(walk[j])
    for s in _unsources(r):
        out[s] += _ungaps(r, s, r.gamma)
    return {s: sorted(x) for s, x in out.items()}


def encode_plain(lists: dict[int, list[int]], **_) -> bytes:
    return b"".join(s.to_bytes(8, "little") + d.to_bytes(8, "little") for s, x in lists.items() for d in x)


def decode_plain(data: bytes, **_) -> dict[int, list[int]]:
    out: dict[int, list[int]] = defaultdict(list)
    for k in range(0, len(data), 16):
        out[int.from_bytes(data[k : k + 8], "little")].append(int.from_bytes(data[k + 8 : k + 16], "little"))
    return dict(out)


CODECS = {"reference": (encode_reference, decode_reference), "chunk": (encode_chunk, decode_chunk), "merge": (encode_merge, decode_merge), "k2": (encode_k2, decode_k2), "multi": (encode_multi, decode_multi), "plain": (encode_plain, decode_plain)}


def encode(edges: DataFrame, codec: str, width: int = 1024, **options) -> DataFrame:
    """Segments of ``width`` source ids each."""

    def pack(rows: pa.Table) -> pa.Table:
        lists: dict[int, list[int]] = defaultdict(list)
        for s, d in zip(rows.column("src").to_pylist(), rows.column("dst").to_pylist(), strict=True):
            lists[s].append(d)
        lists = {s: sorted(lists[s]) for s in sorted(lists)}
        data = CODECS[codec][0](lists, **options)
        return pa.Table.from_pylist([{"seg": rows.column("seg")[0].as_py(), "first_src": min(lists), "last_src": max(lists), "payload": data, "nbits": 8 * len(data)}], schema=_ARROW)

    return edges.select(F.floor(F.col("src") / width).alias("seg"), "src", "dst").groupBy("seg").applyInArrow(pack, SEGMENTS)


def decode(segments: DataFrame, codec: str, **options) -> DataFrame:
    """The edges of segments."""

    def unpack(batches):
        for batch in batches:
            for data in batch.column("payload").to_pylist():
                lists = CODECS[codec][1](data, **options)
                src, dst = [s for s, x in lists.items() for _ in x], [d for x in lists.values() for d in x]
                yield pa.RecordBatch.from_arrays([pa.array(src, pa.int64()), pa.array(dst, pa.int64())], names=["src", "dst"])

    return segments.select("payload").mapInArrow(unpack, "src long, dst long")


def out_lists(segments: DataFrame, codec: str, first: int, last: int, **options) -> DataFrame:
    """Edges out of sources first..last: segments outside that range aren't read."""
    own = segments.where((F.col("last_src") >= first) & (F.col("first_src") <= last))
    return decode(own, codec, **options).where(F.col("src").between(first, last))


def neighbors(segments: DataFrame, codec: str, ids: DataFrame, width: int = 1024, **options) -> DataFrame:
    """The edges out of ``ids`` (id): segments (of ``width`` ids, as encoded) that hold none of them aren't decoded. A
    segment's ids are looked up in the order of a hash, so that no list helps the next one."""
    asked = ids.select(F.floor(F.col("id") / width).cast("long").alias("seg"), "id").where("id IS NOT NULL").distinct()
    asked = asked.groupBy("seg").agg(F.transform(F.array_sort(F.collect_list(F.struct(F.xxhash64("id").alias("h"), "id"))), lambda x: x.id).alias("ids"))

    def find(batches):
        for batch in batches:
            for data, own in zip(batch.column("payload").to_pylist(), batch.column("ids").to_pylist(), strict=True):
                lists = CODECS[codec][1](data, **options)
                hit = [(i, lists[i]) for i in own if i in lists]
                src, dst = [i for i, x in hit for _ in x], [d for _, x in hit for d in x]
                yield pa.RecordBatch.from_arrays([pa.array(src, pa.int64()), pa.array(dst, pa.int64())], names=["src", "dst"])

    return segments.join(asked, "seg").select("payload", "ids").mapInArrow(find, "src long, dst long")


def size_bits(segments: DataFrame) -> int:
    return segments.agg(F.coalesce(F.sum("nbits"), F.lit(0)).alias("b")).first()["b"]


def symmetric_split(edges: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Edges that exist both ways, the others, and the others transposed: one codec on each serves both directions."""
    back = edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"))
    both = edges.join(back, ["src", "dst"], "left_semi").select("src", "dst")
    one = edges.join(back, ["src", "dst"], "left_anti").select("src", "dst")
    return both, one, one.select(F.col("dst").alias("src"), F.col("src").alias("dst"))


def site_split(edges: DataFrame, width: int) -> tuple[DataFrame, DataFrame]:
    """Edges within one range of ids, and between ranges: the partitioned k²-tree has a tree for each range, and one more."""
    same = F.floor(F.col("src") / width) == F.floor(F.col("dst") / width)
    return edges.where(same), edges.where(~same)
