import hashlib
import sys
from pathlib import Path

import pytest

sys.path.insert(0, str(Path(__file__).resolve().parents[2]))
corpus_pipeline = pytest.importorskip("corpus_pipeline")

from densegraph.llm import langid, packing  # noqa: E402
from test_decontam import brute as contaminated  # noqa: E402
from test_neardup import brute as near  # noqa: E402
from test_suffix import brute as repeats  # noqa: E402


def test_stages_against_brute_force(spark, sf, tmp_path):
    docs, seen = spark.read.parquet(f"{sf}/documents.parquet"), {}
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES):
        out = stage(spark, docs, sf)
        out.write.parquet(f"{tmp_path}/{k}")
        seen[name] = (docs.collect(), (out := spark.read.parquet(f"{tmp_path}/{k}")).collect())
        assert k == 4 or out.dtypes == docs.dtypes
        docs = out
    texts = lambda rows: [(r.doc_id, r.text) for r in rows]
    a, b = seen["language"]
    assert set(texts(b)) <= set(texts(a)) and len(b) >= 0.98 * len(a)
    first = spark.read.parquet(f"{sf}/documents.parquet")
    found = langid.identify(first, langid.train(first.where(~langid.held_out(first.doc_id, 3, 1)))).collect()
    assert {r.doc_id for r in b} == {r.doc_id for r in found if r.lang_pred != "und" and r.score >= 0.5}
    a, b = seen["near_duplicates"]
    kept = {i for i, _, _, k in near(texts(a), 80) if k}
    assert sorted(b) == sorted(r for r in a if r.doc_id in kept)
    a, b = seen["repeated_passages"]
    want = {i: (n, s, k) for i, n, s, k in repeats(texts(a))}
    got = {r.doc_id: r for r in b}
    for r in a:
        n, s, k = want[r.doc_id]
        if not s:
            assert got[r.doc_id] == r
        elif r.doc_id in got:
            assert k.decode(errors="ignore") == "".join(got[r.doc_id].text) or len(got[r.doc_id].text) - len(k.decode(errors="ignore")) <= 4 * len(s)
            assert got[r.doc_id].n_chars == len(got[r.doc_id].text)
    a, b = seen["decontamination"]
    items = [(r.item_id, r.text) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    bad = {i for i, _, n, *_ in contaminated(texts(a), items, 10) if n}
    assert bad and sorted(texts(b)) == sorted(x for x in texts(a) if x[0] not in bad)
    a, b = seen["packed"]
    assert {r.doc_id for r in b} == {r.doc_id for r in a}
    whole = corpus_pipeline.run(spark, sf).collect()
    place = lambda rows: sorted((r.doc_id, r.piece, r.start, r.length, r.ids_crc32) for r in rows)
    assert place(whole) == place(b)


def test_odd_rows(spark, tmp_path):
    text = " ".join(hashlib.md5(str(k).encode()).hexdigest() for k in range(40))
    rows = [(None, None, None, "x"), (1, "", "en", "x"), (2, text, "en", "x"), (2, text, "en", "x"), (3, text + " more", None, None), (None, "some words of nobody", "en", "x"), (4, "1 2 3", "en", "y")]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, rest string")
    (tmp_path / "sf").mkdir()
    spark.createDataFrame([(1, "nothing at all like it")], "item_id long, text string").write.parquet(f"{tmp_path}/sf/benchmark.parquet")
    for rows_in in (df, df.limit(0)):
        docs = rows_in
        for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
            path = f"{tmp_path}/{k}-{rows_in is df}"
            stage(spark, docs, f"{tmp_path}/sf").write.parquet(path)
            docs = spark.read.parquet(path)
        got = sorted({r.doc_id for r in docs.collect() if r.doc_id is not None})
        assert got == ([2] if rows_in is df else [])
    assert packing.CAPACITY == 4096
