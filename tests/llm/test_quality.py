import re
from collections import Counter, defaultdict

from densegraph.llm import quality

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def base(t):
    t = t or ""
    w = WORD.findall(t)
    runs = [tuple(w[i : i + 3]) for i in range(len(w) - 2)]
    c = Counter(runs)
    cov = {i + k for i, r in enumerate(runs) if c[r] > 1 for k in range(3)}
    lines = [x for x in t.split("\n") if WORD.search(x)]
    failed = len(w) < 50 or 100 * len(cov) > 50 * len(w)
    return (len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t)), len(lines) - len(set(lines)), len(cov), failed)


def norm(x):
    return re.sub(r"[\W_]+", " ", x.lower()).strip()


def brute(rows, max_docs, share, least):
    docs = defaultdict(set)
    hosts = defaultdict(set)
    for i, t, s in rows:
        hosts[s or ""].add(i)
        for x in (t or "").split("\n"):
            if norm(x):
                docs[(s or "", norm(x))].add(i)
    bad = {k for k, v in docs.items() if len(v) > max_docs and len(v) > share * len(hosts[k[0]])}
    tot, out, removed = Counter(), Counter(), defaultdict(set)
    for i, t, s in rows:
        for k, x in enumerate((t or "").split("\n")):
            if norm(x):
                n = len(WORD.findall(x))
                tot[i] += n
                if (s or "", norm(x)) in bad:
                    out[i] += n
                    removed[i].add(k)
    return {(i, t): (*base(t), sorted(removed[i]), out[i], bool(tot[i]) and tot[i] - out[i] < least * tot[i]) for i, t, s in rows}


def test_against_brute_force(spark):
    long = " ".join(f"w{k}" for k in range(80))
    rows = [(k, f"Follow us, on Foo!\nown {k} line\n{long} {k}", "a") for k in range(6)]
    rows += [(10 + k, f"FOLLOW us on foo\nshort {k}", "a") for k in range(4)]
    rows += [(20 + k, f"follow us on foo\n{long}", "b") for k in range(2)]
    rows += [(30, None, "a"), (31, "", None), (None, "x y z x y z # $\nq\nq\n\n \t", None), (32, "a b c d a b c d", ""), (33, "é ü | " * 30000, "c"), (34, "one\x0btwo\x0cthree\x1cfour", "c"), (35, long, "b"), (35, long + " q", "b"), (36, "same " * 60, "z")]
    df = spark.createDataFrame([(*r, 1, "h") for r in rows], "doc_id long, text string, source string, removed int, host string").repartition(5)
    for limits in ((3, 0.001, 0.3), (1, 0.001, 0.9), (3, 0.99, 0.3)):
        want = sorted(((i, *v) for (i, _), v in brute(rows, *limits).items()), key=str)
        got = quality.quality_rules(df, *limits).collect()
        assert all(r.kept == (not r.base_failed and not r.depleted) for r in got)
        assert sorted((tuple(r)[:-1] for r in got), key=str) == want
    assert quality.quality_rules(df.limit(0)).count() == 0


def test_cleaned_texts(spark):
    long = "\n".join(" ".join(f"{c}{k}" for c in "abcde") for k in range(12))
    rows = [(k, f"Share this!\n{long} {k}\nShare this!", "a", k) for k in range(5)]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string, i int")
    assert quality.cleaned(df, quality.quality_rules(df, max_docs=3)).count() == 0  # one line in fourteen is left of each
    got = quality.cleaned(df, quality.quality_rules(df, max_docs=3, least_left=0.0)).orderBy("doc_id").collect()
    assert [(r.text, r.i) for r in got] == [(f"a11 b11 c11 d11 e11 {k}", k) for k in range(5)]
    got = quality.cleaned(df, quality.quality_rules(df)).orderBy("doc_id").collect()
    assert [r.text for r in got] == [r[1] for r in rows]
