import re

from densegraph.llm import decontam
from densegraph.llm.queries import QUERIES

WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")


def words(t):
    return WORD.findall(re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))


def brute(docs, items, n):
    out = []
    for i, t in docs:
        w, hit, found = words(t), set(), set()
        for item, x in items:
            v = words(x)
            for k in range(max(1, len(v) - n + 1) if v else 0):
                win = v[k : k + n]
                for j in range(len(w) - len(win) + 1):
                    if w[j : j + len(win)] == win:
                        hit.update(range(j, j + len(win)))
                        found.add("" if item is None else str(item))
        out.append((i, len(w), len(hit), sorted(found), [w[j] for j in sorted(hit)]))
    return sorted(out, key=str)


def got(df, texts):
    out = []
    for r in df.collect():
        cut = [w for s in r.spans for w in words(texts[r.doc_id].encode()[s.start : s.end].decode())]
        out.append((r.doc_id, r.n_words, r.n_hit, r["items"], cut))
    return sorted(out, key=str)


def test_against_brute_force(spark):
    items = [(1, "Alpha beta gamma delta epsilon!"), (2, "one two"), (3, None), (4, "..."), (10, "Beta; Gamma x delta"), (None, "null item here now"), (1, "Alpha beta gamma delta epsilon!"), (5, "é ü É")]
    docs = [(1, "x ALPHA, beta\ngamma delta-epsilon alpha beta gamma delta epsilon y"), (2, None), (3, ""), (4, "one  two one two"), (5, "twone two"), (6, "é\tü É null item here"), (7, "z " * 70000 + "alpha beta gamma"), (7 + 1, "null item HERE now one two three")]
    df = spark.createDataFrame([(*d, "n", "m") for d in docs], "doc_id long, text string, items string, n_words string")
    it = spark.createDataFrame(items, "item_id long, text string")
    for n in (1, 3, 10):
        assert got(decontam.decontaminate(df, it, n), dict(docs)) == brute(docs, items, n)
    assert decontam.decontaminate(df.limit(0), it, 3).count() == 0
    assert all(r.n_hit == 0 for r in decontam.decontaminate(df, it.limit(0), 3).collect())


def test_blocks_of_a_large_benchmark(spark, sf, monkeypatch):
    docs, items = (spark.read.parquet(f"{sf}/{x}.parquet") for x in ("documents", "benchmark"))
    whole = sorted(map(str, decontam.decontaminate(docs, items).collect()))
    for most in (8_000, 20_000):
        monkeypatch.setattr(decontam, "BLOCK", most)
        assert sorted(map(str, decontam.decontaminate(docs, items).collect())) == whole


def test_rows_of_one_id_and_runs_that_meet_across_blocks(spark, monkeypatch):
    items = [(1, "a b c d"), (2, "c d e"), (3, "e f"), (4, "x y")]
    docs = [(1, "a b c d e f g"), (1, "x y"), (1, "x y"), (None, "a b c d"), (2, None), (3, "e f e f")]
    df, it = spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")
    whole = sorted(map(str, decontam.decontaminate(df, it, 3).collect()))
    monkeypatch.setattr(decontam, "BLOCK", 1)
    assert sorted(map(str, decontam.decontaminate(df, it, 3).collect())) == whole and len(whole) == 6


def test_query(spark, sf):
    docs = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    items = [(r.item_id, r.text) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    want = {x[0]: x for x in brute(docs, items, 10)}
    rows = QUERIES["op5_benchmark_decontamination"](spark, sf).collect()
    assert len(rows) == len(docs) and sum(r.contaminated for r in rows) > 0
    for r in rows:
        w = want[r.doc_id]
        assert (r.n_words, r.n_hit, r.n_items, r.items_sha256, r.contaminated) == (w[1], w[2], len(w[3]), decontam.digest(w[3]), w[2] > 0)
