import zlib
from collections import defaultdict

import numpy as np
import pytest
from densegraph.llm import encode, packing, tokenfile
from densegraph.llm.queries import QUERIES

TEXTS = [None, "", " \t", "Hello, world! it's 12.5% é <|endoftext|> <|ENDOFTEXT|>", "a" * 5000, "x\x1cy z w  q ...'s don't 'LL K̊ ΑΣ ẞtraße İ", "The cat; the CAT. the cat: " * 900, "dup", "dup"]


def frame(spark, rows):
    return spark.createDataFrame(rows, "doc_id long, text string, length string, part string, ids string")


def rows():
    return [(i if i != 3 else None, t, "x", None, "y") for i, t in enumerate(TEXTS)]


def library():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(encode.default_path())


def test_ids_are_the_librarys(spark, sf):
    lib, own = library(), encode.Encoder(encode.default_path())
    assert own.plain_model
    for t in TEXTS + [r.text for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]:
        assert own.ids(t).tolist() == lib.encode(t or "", add_special_tokens=False).ids


@pytest.mark.parametrize("n", [0, 1, 255, 256, 257, 5000])
@pytest.mark.parametrize("most", [1, 2, 300, 49408, 2**32])
def test_blocks_round_trip(n, most):
    ids = np.random.default_rng(n + most).integers(0, most, n).astype(np.uint32)
    ids[::97] = most - 1
    s = tokenfile.Segment(tokenfile.pack(ids))
    assert s.ids().tolist() == ids.tolist()
    for k in range(s.count):
        assert s.read_block(k).tolist() == ids[k * 256 : (k + 1) * 256].tolist()


def test_outliers_do_not_widen_a_block():
    ids = np.full(25600, 7, np.uint32)
    ids[::64] = 4_000_000_000
    assert len(tokenfile.pack(ids)) < 25600


def test_files(spark, sf, tmp_path):
    lib = library()
    for k, (df, end) in enumerate([(frame(spark, rows()), 2), (spark.read.parquet(f"{sf}/documents.parquet"), 5), (frame(spark, []), 2)]):
        tokenfile.write(df.repartition(5), f"{tmp_path}/{k}", end, segment=500)
        want, at = [], 0
        for r in sorted(df.collect(), key=lambda r: (r.doc_id is not None, r.doc_id, r.text is not None, r.text)):
            ids = lib.encode(r.text or "", add_special_tokens=False).ids + [end]
            want.append((r.doc_id, at, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()), ids))
            at += len(ids)
        got = sorted(tokenfile.read(spark, f"{tmp_path}/{k}", with_ids=True).collect(), key=lambda r: r.start)
        assert [tuple(r) for r in got] == want


def naive_best_fit(lengths, capacity):
    bins = []
    for x in sorted(lengths, reverse=True):
        fit = [b for b in bins if b[0] >= x]
        if fit:
            b = min(fit, key=lambda b: b[0])
        else:
            bins.append(b := [capacity])
        b[0] -= x
    return sorted(b[0] for b in bins)


@pytest.mark.parametrize("seed", range(6))
def test_plan_is_best_fit_decreasing(seed):
    rng = np.random.default_rng(seed)
    lengths = rng.integers(1, [5, 20, 101, 101, 60, 100][seed] , 700).tolist() + [100] * 3
    hist = defaultdict(int)
    for x in lengths:
        hist[x] += 1
    used, ranks = defaultdict(list), defaultdict(int)
    for length, first, n, start, per, offset in packing.plan(hist, 100):
        assert first == ranks[length]
        ranks[length] += n
        for k in range(n):
            used[start + k // per].append((offset + k % per * length, length))
    assert dict(ranks) == dict(hist) and sorted(used) == list(range(len(used)))
    for own in used.values():
        at = 0
        for offset, length in sorted(own):
            assert offset == at
            at += length
        assert at <= 100
    assert sorted(100 - sum(x for _, x in own) for own in used.values()) == naive_best_fit(lengths, 100)


def test_pack(spark, sf):
    lib = library()
    for df in (frame(spark, rows()), spark.read.parquet(f"{sf}/documents.parquet"), frame(spark, [])):
        want = []
        for r in df.collect():
            ids = lib.encode(r.text or "", add_special_tokens=False).ids + [1]
            want += [(r.doc_id, k, s, len(p := ids[s : s + 512]), zlib.crc32(np.array(p, "<u4").tobytes())) for k, s in enumerate(range(0, len(ids), 512))]
        got = packing.pack(df.repartition(4), 1, capacity=512).collect()
        key = lambda x: (x[0] is None, x)
        assert sorted((tuple(r)[:5] for r in got), key=str) == sorted(want, key=str)
        bins = defaultdict(list)
        for r in got:
            bins[r.sequence_id].append((r.offset, r.length))
        for own in bins.values():
            at = 0
            for offset, length in sorted(own):
                assert offset == at
                at += length
            assert at <= 512
        assert sorted(512 - sum(x for _, x in own) for own in bins.values()) == naive_best_fit([x[3] for x in want], 512)


def test_queries(spark, sf):
    assert QUERIES["op7_token_files"](spark, sf).count() == 200
    assert QUERIES["op10_best_fit_packing"](spark, sf).agg({"doc_id": "max"}).collect()


def test_odd_chunks_have_the_librarys_ids():
    enc = encode.Encoder(encode.default_path())
    text = "Word word, WORD. é É, ñandú; straße İstanbul ΑΣ, . ,, a.b x1 " + "q" * 70 + ", don't a b é ﬁ"
    for _ in range(2):
        assert enc.ids(text).tolist() == enc.tokenizer.encode(text, add_special_tokens=False).ids


def test_many_texts_at_once_and_runs_of_signs_once(monkeypatch):
    import pyarrow as pa

    enc = encode.Encoder(encode.default_path())
    want = [enc.tokenizer.encode(t or "", add_special_tokens=False).ids for t in TEXTS]
    assert [x.tolist() for x in enc.many(pa.array(TEXTS))] == want
    assert [x.tolist() for x in enc.many(pa.array(TEXTS * 2)[3:12])] == (want * 2)[3:12]
    assert enc.many(pa.array([], pa.string())) == [] and [len(x) for x in enc.many(pa.array([None, ""], pa.string()))] == [0, 0]
    words = [f"{a}{b}q{s}" for a in "aeiouÉ" for b in "bcdf" for s in ("###", "&&&.", "'", '"', "<|", "!?", "'s", "<|endoftext|>", "")]
    want, calls = enc.tokenizer.encode(" ".join(words), add_special_tokens=False).ids, []
    whole = enc._whole
    monkeypatch.setattr(enc, "_whole", lambda t: (calls.append(t), whole(t))[1])
    assert enc.many(pa.array(["  ".join(words)]))[0].tolist() == want
    assert sorted(t for t in calls if not any(c.isalpha() for c in t)) == sorted(["###", "&&&.", "'", '"', "<|", "!?"])
    assert len(calls) == 6 + 2 * 24  # and chunks with letters behind a sign, once each
