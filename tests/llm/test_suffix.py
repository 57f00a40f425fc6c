import hashlib
import random

import numpy as np
import pytest
from densegraph.llm import suffix, textscan
from densegraph.llm.queries import QUERIES


def brute(rows, length=100):
    """rows: (doc_id, text); by a dictionary of all strings of that many bytes."""
    first = {}
    order = sorted(range(len(rows)), key=lambda k: (rows[k][0] is not None, rows[k][0] or 0))
    raw = [(t or "").encode() for _, t in rows]
    for k in order:
        key = (rows[k][0] is not None, rows[k][0] or 0)
        for p in range(len(raw[k]) - length + 1):
            w = raw[k][p : p + length]
            first[w] = min(first.get(w, (*key, p)), (*key, p))
    out = []
    for k, (i, _) in enumerate(rows):
        gone = np.zeros(len(raw[k]) + 1, bool)
        for p in range(len(raw[k]) - length + 1):
            if first[raw[k][p : p + length]] < (i is not None, i or 0, p):
                gone[p : p + length] = True
        edge = np.flatnonzero(np.diff(np.concatenate(([0], gone.astype(int)))))
        kept = bytes(b for b, g in zip(raw[k], gone, strict=False) if not g)
        out.append((i, len(raw[k]), [(int(a), int(b)) for a, b in edge.reshape(-1, 2)], kept))
    return sorted(out, key=str)


def got(df):
    return sorted([(r.doc_id, r.n_bytes, [(s.start, s.end) for s in r.spans], bytes(r.kept)) for r in df.collect()], key=str)


def made(seed):
    rng = random.Random(seed)
    letters = "abcdé \n" if seed % 2 else "ab"
    text = lambda n: "".join(rng.choice(letters) for _ in range(n))
    passages = [text(rng.randrange(60, 400)) for _ in range(8)]
    rows = []
    for k in range(40):
        parts = []
        for _ in range(rng.randrange(1, 6)):
            p = rng.choice(passages)
            a, b = sorted(rng.sample(range(len(p) + 1), 2)) if rng.random() < 0.5 else (0, len(p))
            parts += [text(rng.randrange(0, 50)), p[a:b]]
        rows.append((k * 13 % 101, "".join(parts)))
    rows += [(200, None), (201, ""), (202, "x" * 99), (203, "x" * 100), (204, "x" * 101), (205, "ab " * 200), (206, rows[0][1]), (None, rows[1][1]), (207, "a\x00b" * 90)]
    return rows


@pytest.mark.parametrize("seed", [1, 2, 3, 4])
def test_against_all_strings(spark, seed):
    rows = made(seed)
    df = spark.createDataFrame([(*r, b"x", 1) for r in rows], "doc_id long, text string, blob binary, tag int").repartition(7)
    assert got(suffix.remove_repeats(df)) == brute(rows)


@pytest.mark.parametrize("most", [2, 7, 16, 100])
def test_previous_factors(most):
    """The array itself, against every pair of places."""
    rng = np.random.default_rng(most)
    for n, letters in ((most, 2), (250, 1), (250, 2), (400, 3)):
        data = rng.integers(0, letters, n + most).astype(np.uint8)
        data[n // 2 :] = data[: len(data) - n // 2]
        starts = rng.permutation(n + 1)[: n - 3 if n > most else 1]
        position = rng.permutation(len(starts)) // 2  # some places stand at one position
        raw = data.tobytes()
        common = lambda a, b: next((k for k in range(most) if raw[a + k] != raw[b + k]), most)
        want = [max((common(a, b) for b, q in zip(starts, position, strict=True) if q < p), default=0) for a, p in zip(starts, position, strict=True)]
        assert suffix.longest_previous_factors(data, starts, position, most).tolist() == want


def test_rows_of_one_id(spark):
    rng = random.Random(9)
    a, b = ("".join(rng.choice("abcdef") for _ in range(300)) for _ in "ab")
    rows = [(1, a), (1, a), (1, b + a), (2, a[50:250]), (2, b), (3, b[:120] + a[100:250]), (3, b[:120] + a[100:250])]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    assert got(suffix.remove_repeats(df)) == brute(rows)
    assert suffix.remove_repeats(df.limit(0)).count() == 0


def test_long_texts_and_small_buffers(spark, monkeypatch):
    rng = random.Random(5)
    monkeypatch.setattr(textscan, "GROUP", 700)
    base = "".join(rng.choice("abcdefgh ") for _ in range(4000))
    rows = [(1, base), (2, base[:1500] + "Q" + base[1500:]), (3, base[1000:3000] + base[:800]), (4, "z" * 5000)]
    data = np.frombuffer("".join(t for _, t in rows).encode(), np.uint8)
    import pyarrow as pa

    batch = pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows]), pa.array([7] * 4, pa.int32()), pa.array([r[1] for r in rows])], names=["d", "tag", "text"])
    runs = list(suffix._text_anchors(batch, 100))
    covered = {d: 0 for d, _ in rows}
    for cols in runs:
        for d, n in zip(cols[2].tolist(), cols[6].tolist(), strict=True):
            covered[d] += n
    assert covered == {d: len(t) - 99 for d, t in rows} and len(data)
    assert got(suffix.remove_repeats(spark.createDataFrame(rows, "doc_id long, text string"))) == brute(rows)


def test_kept_text(spark):
    base = "é" * 70
    df = spark.createDataFrame([(1, "x" + base), (2, base[:60] + "ü")], "doc_id long, text string")
    r = suffix.remove_repeats(df, with_text=True).orderBy("doc_id").collect()
    assert r[0].kept_text == "x" + "é" and r[1].kept_text == "ü"


def test_query(spark, sf):
    rows = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    want = [(i, n, sum(b - a for a, b in s), len(s), hashlib.sha256(k).hexdigest()) for i, n, s, k in brute(rows)]
    assert sorted(tuple(r) for r in QUERIES["op8_suffix_dedup"](spark, sf).collect()) == sorted(want)
