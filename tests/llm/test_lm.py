import re
import zlib
from collections import Counter
from math import isclose, log10

import numpy as np
from densegraph.llm import lm, textscan
from densegraph.llm.queries import QUERIES

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def split(t):
    return WORD.findall(re.sub("[A-Z]", lambda m: m[0].lower(), t or "")) + ["\n"]


def middle(c):
    """The middle of the counts of one level: 1 to 15 alone, then four levels to a doubling."""
    if c < 16:
        return float(c)
    step = 1 << (c.bit_length() - 3)
    return c // step * step + (step - 1) / 2


def brute(rows):
    """Exact base scores, and the model's with counts in their levels' middles but no false positives."""
    out = lambda i: zlib.crc32(b"" if i is None else str(i).encode()) % 7 == 2
    one, two = Counter(), Counter()
    for i, t in rows:
        if not out(i):
            w = split(t)
            one.update(w)
            two.update(zip(["\t", *w[:-1]], w, strict=True))
    n, v = sum(one.values()), len(one)
    found = []
    for i, t in rows:
        w, score = split(t), 0.0
        for k, x in enumerate(w):
            b = w[k - 1] if k else "\t"
            c = one["\n" if b == "\t" else b]
            add = max(c, 1) ** 0.7
            p = (min(c, middle(two[b, x])) + add * (one[x] + 1) / (n + v + 1)) / (c + add)
            score += log10(p)
        found.append((i, out(i), len(w), sum(one[x] > 0 for x in w), n, sum(log10((one[x] + 1) / (n + v + 1)) for x in w), score))
    return sorted(found, key=str)


def same(got, want, rel=1e-9):
    got = sorted((tuple(r) for r in got), key=str)
    assert [g[:5] for g in got] == [w[:5] for w in want]
    assert all(isclose(g[5], w[5], rel_tol=1e-9, abs_tol=1e-9) for g, w in zip(got, want, strict=True))
    off = [abs(g[6] - w[6]) / max(1, abs(w[6])) for g, w in zip(got, want, strict=True)]
    assert np.mean(off) < rel, off


def test_against_counts(spark):
    rows = [(k, f"The cat {k % 3} sat on the mat mat {'dog ' * (k % 5)}") for k in range(40)] + [(None, None), (None, ""), (77, " \n"), (78, "é É x\x0by"), (78, "é É x\x0by"), (79, "Unseen words only " * 30000)]
    df = spark.createDataFrame([(*r, "x", 1) for r in rows], "doc_id long, text string, block string, held_out int").repartition(5)
    same(lm.score(df, bits_per_event=64).collect(), brute(rows), 1e-6)
    assert lm.score(df.limit(0)).count() == 0
    only = df.where("doc_id = 9")  # held out: nothing to learn from
    assert [(r.n_known, r.train_tokens, r.base_score, r.score) for r in lm.score(only).collect()] == [(0, 0, 0.0, 0.0)] or zlib.crc32(b"9") % 7 != 2


def test_filter():
    """Levels never fall short, and false positives are as rare whatever the number of events."""
    rng = np.random.default_rng(3)
    for n in (2000, 200_000):
        h = np.unique(rng.integers(0, 1 << 51, n).astype(np.uint64) * np.uint64(2))
        c = np.minimum(rng.zipf(1.7, len(h)), 100_000)
        blob = lm.segment(h, c, 12)
        assert len(blob) == -(-12 * lm.levels_of(c).sum() // 8)
        got, want = lm.MIDDLE[lm.levels(blob, h)], np.array([middle(int(x)) for x in c])
        assert (got >= want).all() and (got == want).mean() > 0.99
        assert 0.001 < (lm.levels(blob, h + np.uint64(1)) > 0).mean() < 0.008
    assert not lm.levels(b"", h).any() and lm.segment(h[:0], c[:0], 12) == b""


def test_sums_and_places():
    rng = np.random.default_rng(2)
    for n in (0, 1, 5000):
        h, c = rng.integers(0, 1 << 52, 300)[rng.integers(0, 300, n)].astype(np.uint64), rng.integers(1, 9000, n)
        got, want = lm._summed([h, h], [c, c]), lm._added([h, h], [c, c])
        assert (got[0] == want[0]).all() and (got[1] == want[1]).all()
        keys = textscan.distinct(h)
        assert keys.tolist() == sorted(set(h.tolist()))
        if n:
            assert (textscan.Index(keys, 52).places(h) == np.searchsorted(keys, h)).all()
            assert textscan.Index(keys, 52).places(np.array([(1 << 52) - 1], np.uint64)).tolist() == [len(keys) - 1]
    close = (np.uint64(1) << np.uint64(63)) + rng.integers(0, 4, 999).astype(np.uint64)  # the leading bits don't tell them apart
    assert (np.diff(close[textscan.order(close, 64)].astype(float)) >= 0).all() and (textscan.Index(textscan.distinct(close), 64).places(close) == close % np.uint64(4)).all()


def test_levels():
    c = np.array([*range(1, 5000), 10**6, 10**9])
    assert lm.MIDDLE[lm.levels_of(c)].tolist() == [middle(int(x)) for x in c]


def test_probabilities_sum_to_one():
    """Over the vocabulary and one unknown word, behind any context seen or not."""
    rng = np.random.default_rng(1)
    text = [f"w{k}" for k in rng.zipf(1.6, 3000) % 60]
    one, two = Counter(text), Counter(zip(text, text[1:], strict=False))
    n, v = len(text), len(one)
    for b in [*one, "unseen"]:
        words = [*one, "unknown"]
        ends = float(sum(x for (a, _), x in two.items() if a == b))
        p = lm.smoothed(np.array([(one[w] + 1) / (n + v + 1) for w in words]), np.array([float(two[b, w]) for w in words]), ends)
        assert isclose(p.sum(), 1.0, rel_tol=1e-9) and (p > 0).all()


def test_packed():
    h = np.array([0, 5, 1 << 40, (1 << 64) - 1], np.uint64)
    c = np.array([1, 254, 255, 1 << 40])
    a, b = lm._unpacked(lm._packed(h, c))
    assert a.tolist() == h.tolist() and b.tolist() == c.tolist()
    assert lm._unpacked(lm._packed(h), False)[0].tolist() == h.tolist()
    for bits in (0, 3, 20):
        for k in (0, (1 << bits) - 1):
            g = np.unique(np.random.default_rng(bits).integers(0, 1 << (52 - bits), 4)).astype(np.uint64) + np.uint64(k << (52 - bits))
            for x, y in ((g, c[: len(g)]), (g[:0], c[:0])):
                a, b = lm._full(lm._thin(x, bits, y), bits, k)
                assert a.tolist() == x.tolist() and b.tolist() == y.tolist()


def test_query(spark, sf):
    rows = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    same(QUERIES["op9_bloom_filter_lm"](spark, sf).collect(), brute(rows), 0.02)


def test_filter_follows_its_events(spark, monkeypatch):
    """Every segment gets its bits for each event, and no filter goes to all tasks."""
    assert "max_bits" not in lm.score.__code__.co_varnames
    rng = np.random.default_rng(5)
    h = np.unique(rng.integers(0, 1 << 63, 1 << 17).astype(np.uint64))
    assert len(lm.segment(h, np.full(len(h), 1), 8)) == len(h)
    rows = [(k, "the cat sat on the mat") for k in range(40)]
    want = brute(rows)
    monkeypatch.setattr(type(spark.sparkContext), "broadcast", lambda *_: 1 / 0)
    same(lm.score(spark.createDataFrame(rows, "doc_id long, text string"), bits_per_event=64).collect(), want, 1e-6)
