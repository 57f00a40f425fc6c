import zlib
from collections import Counter

import numpy as np
import pytest
from densegraph.llm import langid
from densegraph.llm.queries import QUERIES

ROWS = [("abc abd xab", "aa"), ("abc abc xab", "aa"), ("äöü abd öö", "bb"), ("äöü zzz öö", "bb"), (None, "aa"), ("abc", None)]


def model(spark, **k):
    return langid.train(spark.createDataFrame(ROWS, "text string, lang string"), **k)


def plain(m, counts, text):
    """The same by dictionaries."""
    n, total = 0, np.zeros(len(m.langs))
    tables = {k: {} for k in (0, *langid.ORDERS)}
    for kind, lang, key, c in counts:
        tables[kind].setdefault(key, {})[lang] = c
    sums = {k: {x: sum(v.get(x, 0) for v in t.values()) + 0.5 * len(t) for x in m.langs} for k, t in tables.items()}
    logs = lambda k, key: np.array([np.log((tables[k][key].get(x, 0) + 0.5) / max(1, sums[k][x])) for x in m.langs])
    word = ""
    words = []
    for ch in (text or "").lower() + " ":
        if ch.isalpha():
            word += ch
        elif word:
            words.append(word)
            word = ""
    for w in words:
        n += 1
        if w in tables[0]:
            total += logs(0, w)
            continue
        for i in range(len(w)):
            for k in langid.ORDERS:
                if i + k <= len(w) and w[i : i + k] in tables[k]:
                    total += logs(k, w[i : i + k]) / len(w)
                    break
    return n, total


def test_scores_are_those_of_dictionaries(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    rows = docs.select("lang", "text")
    seen = Counter()
    for lang, t in rows.dropna().collect():
        for w in "".join(c if c.isalpha() else " " for c in t.lower()).split():
            seen.update([(0, lang, w), *((k, lang, w[i : i + k]) for k in langid.ORDERS for i in range(len(w) - k + 1))])
    m = langid.train(rows)
    assert sum(len(m.keys[k]) for k in m.keys) == len({(k, w) for k, _, w in seen})
    counts = [(*k, n) for k, n in seen.items() if n > 3]
    langs = sorted({c[1] for c in counts})
    m = langid.Model(langs, *(np.array(x) for x in zip(*((k, langs.index(lang), np.uint64(langid._hash(w)), n) for k, lang, w, n in counts), strict=True)))
    texts = [r.text for r in docs.limit(30).collect()] + ["Ünseen wörds ABC", "汉字 qqq", "x" * 50, "ab1cd"]
    for t in texts:
        n, total = plain(m, counts, t)
        got = m.evidence(t)
        assert got[0] == n and np.allclose(got[1], total, rtol=1e-5)
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").coalesce(1)
    for r in langid.identify(df, m).collect():
        n, total = plain(m, counts, texts[r.doc_id])
        mean = total / max(1, n)
        assert r.lang_pred == m.langs[int(total.argmax())] and r.score == pytest.approx(1 / np.exp(mean - mean.max()).sum(), rel=1e-5)


def test_edges(spark):
    df = spark.createDataFrame([(1, None, "x"), (2, "", "x"), (3, " 12 .,\n", "x"), (None, "abc", "x"), (5, "ÄÖÜ", "x"), (6, "abc " * 100000 + "zzz", "x"), (6, "abc", "x")], "doc_id long, text string, lang_pred string")
    got = sorted((tuple(r)[:2] for r in langid.identify(df, model(spark)).collect()), key=str)
    assert got == sorted([(1, "und"), (2, "und"), (3, "und"), (None, "aa"), (5, "bb"), (6, "aa"), (6, "aa")], key=str)
    nothing = langid.train(spark.createDataFrame([], "text string, lang string"))
    assert {(r.lang_pred, r.score) for r in langid.identify(df, nothing).collect()} == {("und", 0.0)}
    assert langid.identify(df.limit(0), model(spark)).count() == 0
    assert model(spark).keys[0].size == 6 and model(spark).langs == ["aa", "bb"]


def test_query(spark, sf):
    lang = {r.doc_id: r.lang for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    rows = QUERIES["op4_word_first_language"](spark, sf).collect()
    assert len(rows) == len(lang) and all(0 <= r.score <= 1 and r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 3 == 1) for r in rows)
    out = [r for r in rows if r.held_out]
    assert sum(r.lang_pred == lang[r.doc_id] for r in out) >= 0.95 * len(out)
